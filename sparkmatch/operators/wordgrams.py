"""The graph of successive word grams, without a join and with few bytes an occurrence on disk.

Words are what single spaces separate, a gram is three of them, its vertex the dense rank of all different grams by
bytes, its edge to the next gram weighs the number of times that both follow each other. Texts lie in chunks. A chunk
sends its different grams, sorted and without the words that a gram shares with the one before, to ranges of grams. A
range ranks what all chunks sent and answers each with rising numbers. The chunk, which sorts its grams once more, reads
its edges off these, and ranges of edges sum them. All rows in between are compressed blocks.

Null texts are left out; a text of fewer than four words has no edge, but its gram, if it has one, counts for the
ranks. A text longer than a chunk is cut so that every edge lies in one piece.
"""

from __future__ import annotations

from bisect import bisect_left

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkmatch.operators.protocol import batch_bytes
from sparkmatch.storage import durable, release, trimmed

CHUNK_BYTES, RANGE_WORDS, SAMPLE, ROWS = 6 << 20, 1_500_000, 60, 1 << 16


# -- blocks -----------------------------------------------------------------------------------
def _zip(*parts) -> bytes:
    """Arrays in one compressed block, after a head with their sizes."""
    raw = [np.ascontiguousarray(x).view(np.uint8) for x in parts]
    body = np.concatenate(raw).tobytes()
    return np.array([len(raw), *map(len, raw)], np.int64).tobytes() + (pa.compress(body, "zstd", asbytes=True) if body else b"")


def _unzip(block: bytes) -> list[np.ndarray]:
    n = int(np.frombuffer(block, np.int64, 1)[0])
    sizes = np.frombuffer(block, np.int64, n, 8)
    ends = np.cumsum(sizes)
    body = np.frombuffer(pa.decompress(pa.py_buffer(block).slice(8 * n + 8), int(ends[-1]), "zstd") if ends[-1] else b"", np.uint8)
    return [body[e - s:e] for s, e in zip(sizes.tolist(), ends.tolist())]


def _planes(x: np.ndarray) -> np.ndarray:
    """Whole numbers from 0 up, lowest bytes first: those of all numbers, then the next ones, as far as the largest needs."""
    width = (int(x.max(initial=0)).bit_length() + 7) // 8
    return x.astype(np.int64).view(np.uint8).reshape(-1, 8)[:, :width].T.copy().reshape(-1)


def _numbers(planes: np.ndarray, n: int) -> np.ndarray:
    out = np.zeros((n, 8), np.uint8)
    if len(planes):
        out[:, :len(planes) // n] = planes.reshape(-1, n).T
    return out.view(np.int64).reshape(-1)


def _word_parts(words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Lengths and bytes of a fresh binary array."""
    offsets = np.frombuffer(words.buffers()[1], np.int64, len(words) + 1)
    data = words.buffers()[2]
    return _planes(np.diff(offsets)), np.frombuffer(data, np.uint8, int(offsets[-1])) if data is not None else np.array([], np.uint8)


def _words(lengths: np.ndarray, data: np.ndarray, n: int) -> pa.Array:
    offsets = np.zeros(n + 1, np.int64)
    np.cumsum(_numbers(lengths, n), out=offsets[1:])
    return pa.Array.from_buffers(pa.large_binary(), n, [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(data))])


def _rows(names: str, *columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c) for c in columns], names=names.split())


# -- order ------------------------------------------------------------------------------------
def _ranked(key: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Dense rank of each key, the order of the keys, and where in that order each different key starts."""
    order = np.argsort(key)
    now = key[order]
    new = np.ones(len(key), bool)
    new[1:] = now[1:] != now[:-1]
    rank = np.empty(len(key), np.int64)
    rank[order] = np.cumsum(new) - 1
    return rank, order, np.flatnonzero(new)


def _dense(*keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``_ranked`` by several whole numbers from 0 up, the first one first."""
    at = keys[0].astype(np.int64)
    for k in keys[1:]:
        bits = int(k.max(initial=0)).bit_length()
        if int(at.max(initial=0)).bit_length() + bits > 63:
            at = _ranked(at)[0]
        at = at << bits | k
    return _ranked(at)


def _places(words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Place of each different word inside a gram, where a space follows, and at its end: characters below the space tell them apart."""
    def place(x: pa.Array) -> np.ndarray:
        out = np.empty(len(x), np.int64)
        out[pc.sort_indices(x).to_numpy()] = np.arange(len(x))
        return out

    space = pa.scalar(b" ", pa.large_binary())
    return place(pc.binary_join_element_wise(words, pa.scalar(b"", pa.large_binary()), space)), place(words)


class Grams:
    """The grams of a chunk's texts: ``at`` has the place of each among the different ones, -1 where none starts."""

    def __init__(self, texts: pa.Array):
        lists = pc.split_pattern(texts, b" ")
        coded = lists.flatten().dictionary_encode()
        self.words, self.codes = coded.dictionary, coded.indices.to_numpy().astype(np.int64)
        offsets = lists.offsets.to_numpy()
        left = np.repeat(offsets[1:], np.diff(offsets)) - np.arange(len(self.codes))
        start = np.flatnonzero(left >= 3)
        self.pairs = np.flatnonzero(left >= 4)  # where a gram and the next one start
        inner, last = _places(self.words)
        rank, order, first = _dense(inner[self.codes[start]], inner[self.codes[start + 1]], last[self.codes[start + 2]])
        self.at = np.full(len(self.codes), -1, np.int64)
        self.at[start] = rank
        self.first = start[order[first]]  # where the different ones start, in their order

    def gram(self, k: int) -> bytes:
        i = self.first[k]
        return b" ".join(self.words[int(c)].as_py() for c in self.codes[i:i + 3])

    def block(self, lo: int, hi: int) -> bytes:
        """The different grams from ``lo`` up to ``hi``; the first and second words only where they change."""
        a, b, c = (self.codes[self.first[lo:hi] + k] for k in range(3))
        new_a, new_b = np.ones(hi - lo, bool), np.ones(hi - lo, bool)
        new_a[1:] = a[1:] != a[:-1]
        new_b[1:] = new_a[1:] | (b[1:] != b[:-1])
        words = [x for codes in (a[new_a], b[new_b], c) for x in _word_parts(self.words.take(pa.array(codes)))]
        return _zip(np.array([hi - lo]), np.packbits(new_a), np.packbits(new_b), *words)


# -- tasks ------------------------------------------------------------------------------------
def _pieces(text: bytes, size: int):
    """A text in pieces of about ``size``: each goes on for three words into the next one."""
    lo = 0
    while len(text) - lo > 2 * size:
        end = cut = text.find(b" ", lo + size)
        for _ in range(3):
            end = text.find(b" ", end + 1) if end >= 0 else end
        if end < 0:
            break
        yield text[lo:end]
        lo = cut + 1
    yield text[lo:]


def _chunks(size: int):
    """Rows (m, words, sample, block) of texts."""
    def work(batches):
        from pyspark import TaskContext

        base = TaskContext.get().partitionId() << 24
        texts, held, m = [], 0, base

        def chunk():
            t = pa.array(texts, pa.large_binary())
            lists = pc.split_pattern(t, b" ")
            flat, offsets = lists.flatten(), lists.offsets.to_numpy()
            start = np.flatnonzero(np.repeat(offsets[1:], np.diff(offsets)) - np.arange(len(flat)) >= 3)
            some = start[np.linspace(0, len(start) - 1, min(SAMPLE, len(start))).astype(np.int64)] if len(start) else []
            sample = [b" ".join(flat[int(i) + k].as_py() for k in range(3)) for i in some]
            return _rows("m words sample block", [m], [len(flat)], pa.array([sample], pa.list_(pa.binary())), [_zip(np.array([len(t)]), *_word_parts(t))])

        for batch in batches:
            for text in batch.column(0).cast(pa.binary()).to_pylist():
                for piece in _pieces(text, size):
                    texts.append(piece)
                    held += len(piece)
                    if held >= size or len(texts) >= ROWS:
                        yield chunk()
                        texts, held, m = [], 0, m + 1
        if texts:
            yield chunk()

    return trimmed(work)


def _texts(block: bytes) -> pa.Array:
    n, lengths, data = _unzip(block)
    return _words(lengths, data, int(n.view(np.int64)[0]))


def _send(bounds: list[bytes]):
    """Blocks (r, m, block) of the different grams of chunks, cut at ``bounds``."""
    def work(batches):
        for batch in batches:
            for m, block in zip(batch.column(0).to_pylist(), batch.column(1)):
                grams = Grams(_texts(block.as_py()))
                n = len(grams.first)
                cuts = [0, *(bisect_left(range(n), b, key=grams.gram) for b in bounds), n]
                for r, (lo, hi) in enumerate(zip(cuts, cuts[1:])):
                    if hi > lo:
                        yield _rows("r m block", pa.array([r], pa.int32()), [m], [grams.block(lo, hi)])

    return trimmed(work)


def _answer(batches):
    """Ranks (m, r, grams, block) inside a range, for each chunk that sent to it, and the number of its different grams."""
    r, senders, blocks = None, [], []
    for batch in batches:
        r = batch.column(0)[0].as_py() if batch.num_rows else r
        senders += batch.column(1).to_pylist()
        blocks += [_unzip(b.as_py()) for b in batch.column(2)]
    if not senders:
        return
    sizes = [int(b[0].view(np.int64)[0]) for b in blocks]
    new = [np.concatenate([np.unpackbits(b[k], count=n) for b, n in zip(blocks, sizes)]).astype(np.int64) for k in (1, 2)]
    count = [[int(np.unpackbits(b[k], count=n).sum()) for b, n in zip(blocks, sizes)] for k in (1, 2)] + [sizes]
    coded = pa.concat_arrays([_words(b[3 + 2 * k], b[4 + 2 * k], n) for k in range(3) for b, n in zip(blocks, count[k])]).dictionary_encode()
    blocks.clear()
    codes, inner_last = coded.indices.to_numpy(), _places(coded.dictionary)
    a, b = sum(count[0]), sum(count[0]) + sum(count[1])
    rank, _, first = _dense(inner_last[0][codes[:a][np.cumsum(new[0]) - 1]], inner_last[0][codes[a:b][np.cumsum(new[1]) - 1]], inner_last[1][codes[b:]])
    at = 0
    for m, n in zip(senders, sizes):
        yield _rows("m r grams block", [m], pa.array([r], pa.int32()), [len(first)], [_zip(np.array([n]), _planes(np.diff(rank[at:at + n], prepend=0)))])
        at += n


def _range_of(lo: np.ndarray, vertices: int, ranges: int) -> np.ndarray:
    """Range of an edge by its smaller end, which is seldom a large one."""
    return np.minimum((ranges * (1 - (1 - lo / vertices) ** 2)).astype(np.int64), ranges - 1)


def _edges(base: list[int], vertices: int, ranges: int):
    """Blocks (q, block) of the edges of chunks, whose texts (r = -1) come before the answers."""
    def edges(block: bytes, answers: list[tuple[int, bytes]]):
        grams = Grams(_texts(block))
        vid = []
        for r, answer in answers:
            n, steps = _unzip(answer)
            vid.append(base[r] + np.cumsum(_numbers(steps, int(n.view(np.int64)[0]))))
        if not len(grams.pairs):
            return
        vid = np.concatenate(vid)
        x, y = vid[grams.at[grams.pairs]], vid[grams.at[grams.pairs + 1]]
        lo, hi = np.minimum(x, y)[x != y], np.maximum(x, y)[x != y]
        if not len(lo):
            return
        _, order, first = _dense(lo, hi)
        w = np.diff(first, append=len(order))
        lo, hi = lo[order[first]], hi[order[first]]
        q = _range_of(lo, vertices, ranges)
        cuts = [0, *(np.flatnonzero(np.diff(q)) + 1).tolist(), len(q)]
        for s, e in zip(cuts, cuts[1:]):
            yield _rows("q block", pa.array([int(q[s])], pa.int32()), [_zip(np.array([e - s]), _planes(np.diff(lo[s:e], prepend=0)), _planes(hi[s:e]), _planes(w[s:e]))])

    def work(batches):
        now, block, answers = None, None, []
        for batch in batches:
            for m, r, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                if m != now:
                    if now is not None:
                        yield from edges(block, answers)
                    now, block, answers = m, None, []
                if r < 0:
                    block = x.as_py()
                else:
                    answers.append((r, x.as_py()))
        if now is not None:
            yield from edges(block, answers)

    return trimmed(work)


def _sum(batches):
    """Edges (u, v, w) of a range."""
    parts = []
    for batch in batches:
        for block in batch.column(1):
            n, lo, hi, w = _unzip(block.as_py())
            n = int(n.view(np.int64)[0])
            parts.append((np.cumsum(_numbers(lo, n)), _numbers(hi, n), _numbers(w, n)))
    if not parts:
        return
    lo, hi, w = (np.concatenate(x) for x in zip(*parts))
    parts.clear()
    _, order, first = _dense(lo, hi)
    w = np.add.reduceat(w[order], first)
    at = order[first]
    for s in range(0, len(at), ROWS):
        i = at[s:s + ROWS]
        yield _rows("u v w", lo[i], hi[i], w[s:s + ROWS])


def gram_edges(texts: DataFrame, chunk: int = CHUNK_BYTES, range_words: int = RANGE_WORDS) -> DataFrame:
    """(u, v, w), u < v, of the grams that follow each other in the first column of ``texts``, without loops."""
    spark = texts.sparkSession
    text = texts.columns[0]
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    with batch_bytes(spark):
        held = durable(texts.filter(F.col(text).isNotNull()).select(text).mapInArrow(_chunks(chunk), "m long, words long, sample array<binary>, block binary"))
        seen = held.select("words", "sample").collect()
        ranges = max(least, -(-sum(r["words"] for r in seen) // range_words))
        some = sorted({bytes(x) for r in seen for x in r["sample"]})
        bounds = sorted({some[len(some) * k // ranges] for k in range(1, ranges)}) if some else []
        sent = held.select("m", "block").mapInArrow(_send(bounds), "r int, m long, block binary")
        answers = durable(sent.repartitionById(len(bounds) + 1, F.col("r")).mapInArrow(trimmed(_answer), "m long, r int, grams long, block binary"))
        grams = {r["r"]: r["n"] for r in answers.groupBy("r").agg(F.max("grams").alias("n")).collect()}
        base = np.cumsum([0, *(grams.get(r, 0) for r in range(len(bounds) + 1))]).tolist()
        both = held.select("m", F.lit(-1).alias("r"), "block").unionByName(answers.select("m", "r", "block"))
        dealt = both.repartition(max(least, -(-len(seen) // 4)), "m").sortWithinPartitions("m", "r")
        edges = durable(dealt.mapInArrow(_edges(base, max(1, base[-1]), ranges), "q int, block binary"))
        release(held)
        release(answers)
    return edges.repartitionById(ranges, F.col("q")).mapInArrow(trimmed(_sum), "u long, v long, w long")
