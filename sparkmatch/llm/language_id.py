"""Language identification by a bidirectional gated recurrent network over bytes.

Two gated recurrent layers read a segment of UTF-8 bytes forwards and backwards; a softmax over
both states labels every byte position. The document's distribution is the mean of its positions'
distributions, its score the largest share. The network is trained here in numpy by
backpropagation through time (Adam, cross-entropy at every position) on ``SEGMENTS_PER_DOC``
segments of each of a bounded sample of labelled documents: ``TRAIN_DOCS`` in equal shares for the
languages, chosen by a hash of the id, whatever their length. Segments are cut on the executors.
Whole texts are labelled: they are cut into segments of ``STEPS`` bytes, each read on its own,
thousands side by side.

Cases: a null text, or one without a letter, is ``und`` with score 0; with no labelled documents
every text is; a null id is never held out; repeated rows get equal results; very long texts are read
in blocks; extra columns, of whatever name, stay in ``row``; an empty table gives an empty one.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sparkmatch.llm.workers import small_batches, trimmed

STEPS, HIDDEN = 64, 8
TRAIN_DOCS, SEGMENTS_PER_DOC, EPOCH_STEPS, BATCH, RATE = 2000, 12, 260, 256, 0.02
BLOCK = 2048  # segments side by side
UNKNOWN = "und"
Params = dict[str, np.ndarray]


def init(classes: int, hidden: int = HIDDEN, seed: int = 7) -> Params:
    rng = np.random.default_rng(seed)
    p = {}
    for d in "fb":
        p["W" + d] = rng.normal(0, 0.3, (256, 3 * hidden))
        p["U" + d] = rng.normal(0, 0.4, (hidden, 3 * hidden))
    p["V"] = rng.normal(0, 0.3, (2 * hidden, classes))
    p["c"] = np.zeros(classes)
    return {k: v.astype(np.float32) for k, v in p.items()}


def _sigmoid(x: np.ndarray) -> np.ndarray:
    x *= 0.5
    np.tanh(x, out=x)
    x += 1
    x *= 0.5
    return x


def _pass(W: np.ndarray, U: np.ndarray, x: np.ndarray, mask: np.ndarray | None, order, keep: list | None = None) -> np.ndarray:
    """States (steps, n, hidden) of one direction over byte ids x (steps, n)."""
    steps, n = x.shape
    k = U.shape[0]
    out, h = np.empty((steps, n, k), np.float32), np.zeros((n, k), np.float32)
    for t in order:
        a, u = W[x[t]], h @ U
        gates = _sigmoid(a[:, : 2 * k] + u[:, : 2 * k])
        z, r, un = gates[:, :k], gates[:, k:], u[:, 2 * k :]
        new = np.tanh(a[:, 2 * k :] + r * un)
        nxt = new + z * (h - new)
        if mask is not None:
            nxt *= mask[t][:, None]
        if keep is not None:
            keep.append((t, h, z, r, un, new))
        out[t] = h = nxt
    return out


def _softmax(states: np.ndarray, p: Params) -> np.ndarray:
    logits = states @ p["V"]
    logits += p["c"]
    logits -= logits.max(axis=-1, keepdims=True)
    np.exp(logits, out=logits)
    logits /= logits.sum(axis=-1, keepdims=True)
    return logits


def positions(p: Params, x: np.ndarray, mask: np.ndarray | None = None) -> np.ndarray:
    """Label distribution (steps, n, classes) of every byte position."""
    f = _pass(p["Wf"], p["Uf"], x, mask, range(len(x)))
    b = _pass(p["Wb"], p["Ub"], x, mask, range(len(x) - 1, -1, -1))
    return _softmax(np.concatenate([f, b], axis=2), p)


def gradients(p: Params, x: np.ndarray, y: np.ndarray, mask: np.ndarray) -> tuple[float, Params]:
    """Mean cross-entropy over the positions of mask, and its gradients, by backpropagation through time."""
    k, kept = p["Uf"].shape[0], {"f": [], "b": []}
    f = _pass(p["Wf"], p["Uf"], x, mask, range(len(x)), kept["f"])
    b = _pass(p["Wb"], p["Ub"], x, mask, range(len(x) - 1, -1, -1), kept["b"])
    states = np.concatenate([f, b], axis=2)
    prob, total = _softmax(states, p), mask.sum()
    cols = np.arange(x.shape[1])
    loss = -float((np.log(prob[:, cols, y] + 1e-9) * mask).sum() / total)
    d = prob.copy()
    d[:, cols, y] -= 1
    d *= mask[:, :, None] / total
    g = {"V": np.einsum("tnh,tnc->hc", states, d, optimize=True), "c": d.sum(axis=(0, 1))}
    ds = d @ p["V"].T
    for direction, part in (("f", ds[:, :, :k]), ("b", ds[:, :, k:])):
        U = p["U" + direction]
        dW, dU, dh = np.zeros_like(p["W" + direction]), np.zeros_like(U), np.zeros((x.shape[1], k), np.float32)
        for t, h, z, r, un, new in reversed(kept[direction]):
            dh = (dh + part[t]) * mask[t][:, None]
            dnew = dh * (1 - z) * (1 - new * new)
            dz = dh * (h - new) * z * (1 - z)
            dr = dnew * un * r * (1 - r)
            da = np.concatenate([dz, dr, dnew], axis=1)
            du = np.concatenate([dz, dr, dnew * r], axis=1)
            np.add.at(dW, x[t], da)
            dU += h.T @ du
            dh = dh * z + du @ U.T
        g["W" + direction], g["U" + direction] = dW, dU
    return loss, g


def cut(raw: bytes, steps: int = STEPS) -> tuple[np.ndarray, np.ndarray]:
    """Segments (n, steps) of byte ids, zero-filled, and their lengths."""
    n = -(-len(raw) // steps)
    out = np.zeros((n, steps), np.uint8)
    out.reshape(-1)[: len(raw)] = np.frombuffer(raw, np.uint8)
    size = np.full(n, steps)
    if n:
        size[-1] = len(raw) - (n - 1) * steps
    return out, size


def train(texts: list[str], langs: list[str], steps_run: int = EPOCH_STEPS, seed: int = 7) -> tuple[Params, list[str]]:
    """Fit on ``SEGMENTS_PER_DOC`` segments of each of the given documents."""
    rng = np.random.default_rng(seed)
    pools: dict[str, list] = {}
    for t, lang in zip(texts, langs, strict=True):
        x, size = cut(t.encode("utf-8"))
        pick = rng.permutation(len(x))[:SEGMENTS_PER_DOC]
        pools.setdefault(lang, []).extend((x[i], size[i]) for i in pick)
    return train_segments(pools, steps_run, seed)


def train_segments(pools: dict[str, list[tuple[np.ndarray, int]]], steps_run: int = EPOCH_STEPS, seed: int = 7) -> tuple[Params, list[str]]:
    """Fit on (bytes, length) segments per language; every language has an equal share of each batch."""
    names, rng = sorted(pools), np.random.default_rng(seed)
    names = [n for n in names if pools[n]]
    if not names:
        return {}, []
    p = init(len(names), seed=seed)
    m, v = ({k: np.zeros_like(w) for k, w in p.items()} for _ in range(2))
    data = [(np.stack([a for a, _ in pools[n]]), np.array([s for _, s in pools[n]])) for n in names]
    per = max(1, BATCH // len(names))
    for step in range(1, steps_run + 1):
        picks = [rng.integers(0, len(size), per) for _, size in data]
        x = np.concatenate([d[0][i] for d, i in zip(data, picks)]).T
        size = np.concatenate([d[1][i] for d, i in zip(data, picks)])
        y = np.repeat(np.arange(len(names)), per)
        mask = (np.arange(STEPS)[:, None] < size[None, :]).astype(np.float32)
        _, g = gradients(p, x, y, mask)
        rate = RATE * (1 - step / (steps_run + 1))
        norm = np.sqrt(sum(float((a * a).sum()) for a in g.values()))
        for k in p:
            a = g[k] * min(1.0, 1.0 / (norm + 1e-9))
            m[k] += 0.1 * (a - m[k])
            v[k] += 0.01 * (a * a - v[k])
            p[k] -= (rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-7)).astype(np.float32)
    return p, names


def label(p: Params, names: list[str], texts: list[str | None]) -> list[tuple[str, float]]:
    """(language, score) of each whole text."""
    live = [i for i, t in enumerate(texts) if names and t and any(map(str.isalpha, t))]
    total, length = np.zeros((len(texts), max(1, len(names)))), np.ones(len(texts))
    xs, sizes, owners = [], [], []
    for i in live:
        x, size = cut(texts[i].encode("utf-8"))
        xs.append(x)
        sizes.append(size)
        owners.append(np.full(len(x), i))
        length[i] = size.sum()
    if live:
        x, size, owner = np.concatenate(xs), np.concatenate(sizes), np.concatenate(owners)
        for rows in (np.flatnonzero(size == STEPS), np.flatnonzero(size < STEPS)):
            for a in range(0, len(rows), BLOCK):
                at = rows[a : a + BLOCK]
                mask = None if size[at[0]] == STEPS else (np.arange(STEPS)[:, None] < size[at][None, :]).astype(np.float32)
                prob = positions(p, np.ascontiguousarray(x[at].T), mask)
                if mask is not None:
                    prob *= mask[:, :, None]
                np.add.at(total, owner[at], prob.sum(axis=0))
    share = total / length[:, None]
    best = share.argmax(axis=1)
    alive = set(live)
    return [(names[best[i]], min(1.0, float(share[i, best[i]]))) if i in alive else (UNKNOWN, 0.0) for i in range(len(texts))]


def held_out(doc_id) -> F.Column:
    """Documents that are never learned from: crc32 of the id as text is 2 modulo 4 (a null id has none)."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", limit: int = TRAIN_DOCS) -> tuple[Params, list[str]]:
    """Train on at most ``limit`` labelled documents that are not held out: an equal share for each language, the first by a hash of the id."""
    usable = docs.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull() & (F.length(text_col) > 0) & ~held_out(F.col(id_col)))
    named = usable.select(F.xxhash64(F.lit(17), F.col(id_col), F.col(text_col)).alias("h"), F.col(text_col).alias("t"), F.col(lang_col).alias("l"))
    sizes = {r["l"]: r["count"] for r in named.groupBy("l").count().collect()}
    if not sizes:
        return {}, []
    per = max(1, limit // len(sizes))
    share = F.lit(1.0)
    for lang, n in sizes.items():  # a task sends about twice a language's share in all, however many tasks there are
        share = F.when(F.col("l") == lang, F.lit(min(1.0, (2 * per + 20) / n))).otherwise(share)
    near = named.filter(F.col("h").bitwiseAND(F.lit((1 << 53) - 1)) <= share * F.lit(float(1 << 53)))
    segments = _segments(near).groupBy("l", "h").agg(F.min("raw").alias("raw"), F.min("size").alias("size"))  # equal rows once
    rank = F.row_number().over(Window.partitionBy("l").orderBy("h"))
    rows = segments.withColumn("rank", rank).filter(F.col("rank") <= per).orderBy("l", "h").collect()
    pools: dict[str, list] = {}
    for r in rows:
        pools.setdefault(r["l"], []).extend(zip(np.frombuffer(r["raw"], np.uint8).reshape(-1, STEPS), r["size"]))
    return train_segments(pools)


def _segments(named: DataFrame) -> DataFrame:
    """(l, h, raw, size): ``SEGMENTS_PER_DOC`` segments of each text, drawn by its hash, side by side, and their lengths."""
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            raws, sizes = [], []
            for h, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                x, size = cut(text.encode("utf-8"))
                pick = np.random.default_rng(h & ((1 << 63) - 1)).permutation(len(x))[:SEGMENTS_PER_DOC]
                raws.append(x[pick].tobytes())
                sizes.append(size[pick].tolist())
            yield pa.RecordBatch.from_arrays([batch.column(2), batch.column(0), pa.array(raws, pa.binary()), pa.array(sizes, pa.list_(pa.int64()))], ["l", "h", "raw", "size"])

    small_batches(named.sparkSession)
    return named.mapInArrow(trimmed(run), T.StructType([T.StructField("l", named.schema["l"].dataType), T.StructField("h", T.LongType()), T.StructField("raw", T.BinaryType()), T.StructField("size", T.ArrayType(T.LongType()))]))


def identify(docs: DataFrame, model: tuple[Params, list[str]], text_col: str = "text") -> DataFrame:
    """(row struct, lang_pred, score) for every row; only the text is read by the model."""
    import pyarrow as pa

    params, names = model

    def run(batches):
        for big in batches:
            at = 0
            texts = big.column(1).to_pylist()
            while at < len(texts):
                end, n = at, 0
                while end < len(texts) and (end == at or n + len(texts[end] or "") <= 1_000_000):
                    n += len(texts[end] or "")
                    end += 1
                got = label(params, names, texts[at:end])
                yield pa.RecordBatch.from_arrays([big.column(0).slice(at, end - at), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], ["row", "lang_pred", "score"])
                at = end

    small_batches(docs.sparkSession)
    rows = docs.select(F.struct("*").alias("row"), F.col(text_col).alias("text"))
    kinds = [rows.schema["row"].dataType, T.StringType(), T.DoubleType()]
    return rows.mapInArrow(trimmed(run), T.StructType([T.StructField(n, k) for n, k in zip(("row", "lang_pred", "score"), kinds, strict=True)]))
