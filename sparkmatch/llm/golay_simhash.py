"""SimHash near-dedup with Golay-code fuzzy keys.

Fingerprint: the majority bits of the XXH64 hashes of a text's word shingles. Two fingerprints of
64 bits that differ in at most four are found without comparing all pairs: the bits are split into
three segments of at most 23, and at most one of them can hold three or more of the four errors,
so two segments differ in at most two bits each. Each segment is decoded with the binary Golay
code to every codeword within distance four of it: one index if a codeword lies within two, else
six. Words that differ in at most two bits share an index (the word between them lies within
three of a codeword, as the code is perfect), so some pair of segments shares a pair of indices.
Those are the keys. Candidates that meet under a key are verified by their distance.

Exact copies collapse to one fingerprint first. Rows of a key are streamed in key order; a run is
compared inside numpy and only a spanning forest of its verified links leaves the task. Runs
longer than ``RUN`` are not compared pairwise: their fingerprints go to ``dense_links``, which
meets them at the words within two bits of each, linear in their number and exact. Fingerprints
are distinct, so a ball of radius four holds 679,121 of them at most, whatever the corpus.

Cases: a null or wordless text has fingerprint zero and links like any other; fewer words than a
shingle give one shingle; repeated rows fall into one group; an empty table gives an empty one.
"""

from __future__ import annotations

from functools import cache
from itertools import accumulate, combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkmatch.llm.workers import small_batches, trimmed
from sparkmatch.operators.components import components
from sparkmatch.plans.iterate import checkpoint_counted
from sparkmatch.storage import durable

SHINGLE, SEED, DISTANCE, RUN, ROWS_PER_FILE = 4, 42, 4, 4096, 250_000
SEGMENTS = ((0, 22), (22, 21), (43, 21))
GOLAY = 0xC75  # fixed value: generator polynomial x^11+x^10+x^6+x^5+x^4+x^2+1 of the (23, 12) code


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    from xxhash import xxh64_intdigest

    words = (text or "").encode("utf-8").lower().split()  # bytes: only A-Z change, only ASCII white space splits
    if not words:
        return 0
    joined = b" ".join(words)
    ends = list(accumulate(map(len, words)))
    ends = [e + i for i, e in enumerate(ends)]
    starts = [0, *(e + 1 for e in ends[:-1])]
    k = min(shingle, len(words))
    count, n = np.zeros(64, np.int64), len(words) - k + 1
    for a in range(0, n, 1 << 16):
        b = min(n, a + (1 << 16))
        h = np.array([xxh64_intdigest(joined[s:e], SEED) for s, e in zip(starts[a:b], ends[a + k - 1 : b + k - 1])], ">u8")
        count += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * count > n).tobytes(), "big")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long with the same bits."""
    import pyarrow as pa

    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        for big in batches:
            for batch in (big.slice(i, 1000) for i in range(0, big.num_rows, 1000)):
                fp = np.array([fingerprint(t, shingle) for t in batch.column(1).to_pylist()], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp)], ["doc_id", "fp"])

    small_batches(docs.sparkSession)
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(trimmed(run), f"doc_id {id_type}, fp bigint")


def _syndrome(word: np.ndarray) -> np.ndarray:
    out = word.astype(np.int64).copy()
    for bit in range(22, 10, -1):
        out ^= np.where(out >> bit & 1, GOLAY << bit - 11, 0)
    return out


@cache
def error_patterns() -> np.ndarray:
    """(2048, 6): the errors of weight four at most that lead from a syndrome to a codeword, the lightest first."""
    out, used = np.full((2048, 6), -1, np.int64), np.zeros(2048, np.int64)
    for weight in range(5):
        errors = np.array([sum(1 << b for b in c) for c in combinations(range(23), weight)], np.int64)
        for e, s in zip(errors.tolist(), _syndrome(errors).tolist(), strict=True):
            light = out[s, 0].item()
            if weight < 4 or light.bit_count() == 3:  # a word within two of a codeword has no other within four
                out[s, used[s]] = e
                used[s] += 1
    return out


def codewords(segment: np.ndarray) -> np.ndarray:
    """(n, 6) indices of the codewords near each segment value, -1 where there are fewer."""
    errors = error_patterns()[_syndrome(segment)]
    return np.where(errors >= 0, (segment[:, None] ^ errors) >> 11, -1)


def keys_of(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, key) for all keys of an array of fingerprints (uint64)."""
    near = [codewords((fp >> np.uint64(at) & np.uint64((1 << bits) - 1)).astype(np.int64)) for at, bits in SEGMENTS]
    rows, keys = [], []
    for tag, (i, j) in enumerate(combinations(range(3), 2)):
        a, b = near[i][:, :, None], near[j][:, None, :]
        key = np.where((a >= 0) & (b >= 0), tag << 24 | a << 12 | b, -1).reshape(len(fp), 36)
        r, c = np.nonzero(key >= 0)
        rows.append(r)
        keys.append(key[r, c])
    return np.concatenate(rows), np.concatenate(keys)


def forest(a: np.ndarray, b: np.ndarray, label: np.ndarray) -> np.ndarray:
    """Join the classes of label (indices of smaller members) over links a-b."""
    while True:
        la, lb = label[a], label[b]
        differ = la != lb
        if not differ.any():
            return label
        a, b, la, lb = a[differ], b[differ], la[differ], lb[differ]
        np.minimum.at(label, np.maximum(la, lb), np.minimum(la, lb))
        while not np.array_equal(nxt := label[label], label):
            label = nxt


def _run_links(fp: np.ndarray, key: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Spanning links (u, v) of the verified pairs in the runs of a sorted key array; fingerprints of longer runs."""
    edge = np.flatnonzero(np.diff(key)) + 1
    begin, stop = np.concatenate([[0], edge]), np.concatenate([edge, [len(key)]])
    size = stop - begin
    dense = np.repeat(size > limit, size)
    last = np.where(dense, 0, np.repeat(stop, size))
    ids, local = np.unique(fp, return_inverse=True)
    label, live, shift = np.arange(len(ids)), np.arange(len(key)), 0
    while live.size:
        shift += 1
        live = live[live + shift < last[live]]
        near = np.bitwise_count(fp[live] ^ fp[live + shift]) <= DISTANCE
        hit = live[near]
        if hit.size:
            label = forest(local[hit], local[hit + shift], label)
    moved = np.flatnonzero(label != np.arange(len(ids)))
    return ids[label[moved]], ids[moved], np.unique(fp[dense])


def link_forest(distinct: DataFrame, run: int = RUN) -> DataFrame:
    """(u, v) links between fingerprints (column fp), enough to give the same components as all verified pairs; v null marks one of a dense run."""
    import pyarrow as pa

    def emit(batches):
        for batch in batches:
            fp = batch.column(0).to_numpy().view(np.uint64)
            for i in range(0, len(fp), 5_000):
                part = fp[i : i + 5_000]
                r, k = keys_of(part)
                yield pa.RecordBatch.from_arrays([pa.array(k.astype(np.int32)), pa.array(part[r].view(np.int64))], ["key", "fp"])

    def meet(batches):
        def give(k, f):
            u, v, dense = _run_links(f, k, run)
            both = np.concatenate([u, dense]).view(np.int64)
            other = pa.array(np.concatenate([v, dense]).view(np.int64), mask=np.arange(len(both)) >= len(u))
            return pa.RecordBatch.from_arrays([pa.array(both), other], ["u", "v"])

        keys, fps, held = [], [], 0
        for batch in batches:
            keys.append(batch.column(0).to_numpy())
            fps.append(batch.column(1).to_numpy().view(np.uint64))
            held += len(keys[-1])
            if held < 300_000:
                continue
            key, fp = np.concatenate(keys), np.concatenate(fps)
            whole = int(np.searchsorted(key, key[-1]))  # the last run may go on
            if whole:
                yield give(key[:whole], fp[:whole])
            keys, fps, held = [key[whole:].copy()], [fp[whole:].copy()], min(len(key) - whole, 299_999 if whole else 0)
        if keys and sum(map(len, keys)):
            yield give(np.concatenate(keys), np.concatenate(fps))

    keyed = distinct.select("fp").mapInArrow(trimmed(emit), "key int, fp bigint")
    return keyed.repartition("key").sortWithinPartitions("key").mapInArrow(trimmed(meet), "u bigint, v bigint")


def dense_links(distinct: DataFrame) -> DataFrame:
    """(u, v) links for fingerprints of dense runs: all that share a word within two bits of both meet there."""
    masks = [0, *(1 << i for i in range(64)), *(1 << i | 1 << j for i, j in combinations(range(64), 2))]
    signed = [m - (1 << 64) if m >> 63 else m for m in masks]
    words = distinct.select("fp", F.explode(F.transform(F.array(*map(F.lit, signed)), lambda m: F.col("fp").bitwiseXOR(m))).alias("word"))
    low = words.groupBy("word").agg(F.min("fp").alias("u"), F.max("fp").alias("hi")).filter("u < hi")
    return words.join(low.select("word", "u"), "word").filter("u < fp").select("u", F.col("fp").alias("v")).distinct()


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, run: int = RUN) -> DataFrame:
    """(doc_id, fp, component_id): documents whose fingerprints link, directly or through others, share the smallest id."""
    printed, seen = checkpoint_counted(fingerprints(docs, id_col, text_col, shingle))
    files = -(-seen["rows"] // ROWS_PER_FILE)
    distinct = durable(printed.groupBy("fp").agg(F.min("doc_id").alias("low")), files=files)
    raw, links_seen = checkpoint_counted(link_forest(distinct, run).distinct(), files=files)
    dense = raw.filter("v is null").select(F.col("u").alias("fp")).distinct()
    links = raw.filter("v is not null").select("u", "v")
    known = links_seen["rows"]
    if not dense.isEmpty():
        links, known = links.union(dense_links(dense)), None
    labels = durable(components(links, rows=known), files=files)
    named = distinct.join(labels, distinct["fp"] == labels["vid"], "left").select("fp", "low", F.coalesce("label", "fp").alias("label"))
    lowest = named.groupBy("label").agg(F.min("low").alias("component_id"))
    by_fp = named.join(lowest, "label").select("fp", "component_id")
    return printed.join(by_fp, "fp").select("doc_id", "fp", "component_id")
