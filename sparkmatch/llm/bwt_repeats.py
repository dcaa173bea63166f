"""Removal of repeated passages with merged Burrows-Wheeler transforms of shards of text.

A text is read in units (``BYTES``, or ``WORDS`` between ASCII white space); a unit says how many
of them make a string that may not occur twice.

1. *Anchors.* In every window of ``depth`` units the ``gram``-unit substring with the smallest hash
   is its anchor, so equal windows have equal anchors at equal offsets. Consecutive windows with
   one anchor form a run; a run whose anchor occurs nowhere else holds no repeated window and goes.
   The text below the windows of a run is its context; equal contexts collapse to one with a count.
2. *Transforms.* Contexts are dealt to bins of bounded size by ranges of their anchors' names, that
   is by ranges of the suffixes that begin there. In a bin every context is a string of phrases,
   which are cut at local minima of a rolling hash and so fall alike wherever the text is alike.
   Shards of these strings get their multi-string Burrows-Wheeler transforms, and transforms are
   merged two by two: starting from "all of the first, then all of the second", the interleave is
   refined by one stable pass per symbol of depth through the last-to-first mapping, which never
   compares or re-sorts suffixes. A boundary that appears in pass t marks a common prefix of t
   symbols, so the passes give the common-prefix array too. Rows of the merged array that share
   an interval with another row (or belong to a context that occurs more than once) repeat for as
   long as the interval's common prefix lasts: every window inside it is a repeated one.
3. *Edges.* A repeat seldom begins and ends at a phrase. Windows that no interval covers, of an
   anchor that has any, are compared by two 64-bit hashes inside the bin. This is exact, as all
   windows that could be equal lie in one bin.
4. *Removal.* Units covered by repeated windows leave their documents; between two words that leave, so does the space.

An anchor with more than ``hot_contexts`` different contexts is cut into pieces of ``PIECE``
windows, dealt by what all windows of a piece have in common, and equal pieces collapse again.
Equality of contexts and windows is by 128 bits.

Cases: a null text is empty; texts shorter than ``depth`` are kept; rows with equal id and text get
equal results (and repeat each other); a passage that repeats inside one document counts; very
long texts are hashed in blocks; extra columns, of whatever name, stay in ``row``; an empty table
gives an empty one.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sparkmatch.llm.workers import small_batches, trimmed
from sparkmatch.plans.iterate import checkpoint_counted
from sparkmatch.storage import durable, release

DEPTH, GRAM, DEPTH_WORDS = 400, 128, 51
BIN_BYTES, SHARD_SYMBOLS, MAX_PASSES, HOT_CONTEXTS, PIECE, ROWS_PER_FILE = 1_500_000, 25_000, 128, 4096, 8, 250_000
BLOCK = 1 << 19  # units of a document that are hashed at a time
_M = (1 << 64) - 1
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True


@dataclass(frozen=True)
class Unit:
    """What a text is counted in: ``depth`` units make a window, phrases are cut within ``reach`` units by grams of ``cut_gram``."""

    name: str
    depth: int
    gram: int
    cut_gram: int
    reach: int
    wide: bool  # a unit is a 64-bit name instead of a byte

    @property
    def width(self) -> int:
        return 8 if self.wide else 1


BYTES = Unit("bytes", DEPTH, GRAM, 8, 16, False)
WORDS = Unit("words", DEPTH_WORDS, 16, 1, 3, True)


def _mix(x: np.ndarray) -> np.ndarray:
    """Spread the bits of an array of uint64 (in place)."""
    for shift, factor in ((31, 0x7FB5D329728EA185), (27, 0x81DADEF4BC2DD44D)):
        x ^= x >> np.uint64(shift)
        x *= np.uint64(factor)
    x ^= x >> np.uint64(33)
    return x


_HASH: dict[int, tuple] = {}


def _tables(seed: int, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Values of the 256 bytes, and powers of a base and of its inverse up to n at least."""
    if seed not in _HASH or len(_HASH[seed][1]) <= n:
        rng = np.random.default_rng(seed)
        values = rng.integers(0, 2**64, 256, dtype=np.uint64)
        base = int(rng.integers(0, 2**64, dtype=np.uint64)) | 5
        powers = []
        for factor in (base, pow(base, -1, 1 << 64)):
            steps = np.full(max(n, BLOCK + 2 * DEPTH) + 1, factor, np.uint64)
            steps[0] = 1
            powers.append(np.cumprod(steps))
        _HASH[seed] = (values, *powers)
    return _HASH[seed]


class Rolling:
    """Hashes of any substring of an array of units in constant time each, by prefix sums modulo 2^64."""

    def __init__(self, data: np.ndarray, seed: int):
        values, up, self.down = _tables(seed, len(data))
        spread = values[data] if data.dtype == np.uint8 else _mix(data ^ values[0])
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(spread * up[: len(data)], out=self.sums[1:])

    def all_of(self, size: int) -> np.ndarray:
        n = len(self.sums) - size
        return _mix((self.sums[size:] - self.sums[:n]) * self.down[:n])

    def some(self, begin: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return _mix((self.sums[stop] - self.sums[begin]) * self.down[begin])


def words_of(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first byte, end, 64-bit name) of each word of a text."""
    data = np.frombuffer(raw, np.uint8)
    space = SPACE[data]
    edge = np.flatnonzero(np.diff(np.concatenate([[True], space, [True]]).view(np.int8)))
    begin, stop = edge[::2], edge[1::2]
    names, i = np.empty(len(begin), np.uint64), 0
    while i < len(begin):
        j = max(i + 1, int(np.searchsorted(stop, begin[i] + BLOCK, side="right")))
        if stop[i] - begin[i] > BLOCK:
            names[i] = int.from_bytes(hashlib.blake2b(raw[begin[i] : stop[i]], digest_size=8).digest(), "big")
        else:
            names[i:j] = Rolling(data[begin[i] : stop[j - 1]], 5).some(begin[i:j] - begin[i], stop[i:j] - begin[i])
        i = j
    return begin, stop, names


def units_of(raw: bytes, unit: Unit) -> np.ndarray:
    return words_of(raw)[2] if unit.wide else np.frombuffer(raw, np.uint8)


def units_of_all(raws: list[bytes], unit: Unit) -> list[np.ndarray]:
    if not unit.wide:
        return [np.frombuffer(r, np.uint8) for r in raws]
    begin, _, names = words_of(b" ".join(raws))
    size = np.fromiter(map(len, raws), np.int64, len(raws)) + 1
    return np.split(names, np.searchsorted(begin, np.cumsum(size)[:-1]))


def _lowest(key: np.ndarray, span: int) -> np.ndarray:
    """The minimum of every ``span`` consecutive values."""
    blocks = -(-len(key) // span)
    grid = np.full(blocks * span, np.uint64(_M))
    grid[: len(key)] = key
    grid = grid.reshape(blocks, span)
    left = np.minimum.accumulate(grid, axis=1).ravel()
    right = np.ascontiguousarray(np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1]).ravel()
    n = len(key) - span + 1
    return np.minimum(right[:n], left[span - 1 : span - 1 + n])


def anchored_runs(data: np.ndarray, depth: int = DEPTH, gram: int = GRAM) -> list[tuple[np.ndarray, ...]]:
    """(anchor hash, context hash 1, context hash 2, first window, windows, anchor offset) arrays per block of a text."""
    out, n = [], len(data)
    for lo in range(0, max(0, n - depth + 1), BLOCK):
        part = data[lo : min(n, lo + BLOCK + depth - 1)]
        one, two = Rolling(part, 1), Rolling(part, 2)
        grams = one.all_of(gram)
        low = np.uint64((1 << 20) - 1)
        best = _lowest((grams & ~low) | np.arange(len(grams), dtype=np.uint64), depth - gram + 1)
        turn = np.flatnonzero(best[1:] != best[:-1]) + 1
        first = np.concatenate([[0], turn])
        stop = np.concatenate([turn, [len(best)]])
        at = (best[first] & low).astype(np.int64)
        count, offset = stop - first, at - first
        tag = _mix((count * 1024 + offset).astype(np.uint64))
        c1 = one.some(first, stop - 1 + depth) ^ tag
        c2 = two.some(first, stop - 1 + depth) + tag
        out.append((grams[at], c1, c2, first + lo, count, offset))
    return out


def runs_of_all(texts: list[np.ndarray], unit: Unit) -> list[tuple[np.ndarray, ...]]:
    """As ``anchored_runs``, for many texts side by side, with the number of the text in front."""
    out, here, size = [], [], 0
    for i, data in enumerate(texts):
        if len(data) > BLOCK:
            out += [(np.full(len(p[0]), i), *p) for p in anchored_runs(data, unit.depth, unit.gram)]
        elif len(data) >= unit.depth:
            if size + len(data) > BLOCK:
                out.append(_runs_side_by_side(texts, here, unit))
                here, size = [], 0
            here.append(i)
            size += len(data)
    if here:
        out.append(_runs_side_by_side(texts, here, unit))
    return out


def _runs_side_by_side(texts: list[np.ndarray], here: list[int], unit: Unit) -> tuple[np.ndarray, ...]:
    flat, which = np.concatenate([texts[i] for i in here]), np.array(here)
    size = np.array([len(texts[i]) for i in here])
    begins = np.cumsum(size) - size
    one, two = Rolling(flat, 1), Rolling(flat, 2)
    grams = one.all_of(unit.gram)
    low = np.uint64((1 << 20) - 1)
    best = _lowest((grams & ~low) | np.arange(len(grams), dtype=np.uint64), unit.depth - unit.gram + 1)
    for b in (begins + size)[:-1]:  # windows that would reach into the next text
        best[b - unit.depth + 1 : b] = np.uint64(_M)
    first = np.concatenate([[0], np.flatnonzero(best[1:] != best[:-1]) + 1])
    stop = np.append(first[1:], len(best))
    inside = best[first] != np.uint64(_M)
    first, stop = first[inside], stop[inside]
    at = (best[first] & low).astype(np.int64)
    count, offset = stop - first, at - first
    tag = _mix((count * 1024 + offset).astype(np.uint64))
    c1 = one.some(first, stop - 1 + unit.depth) ^ tag
    c2 = two.some(first, stop - 1 + unit.depth) + tag
    text = np.searchsorted(begins, first, side="right") - 1
    return which[text], grams[at], c1, c2, first - begins[text], count, offset


@dataclass
class Transform:
    """A multi-string transform: per sorted suffix the symbol before it (0: none), its place in the input and, for whole strings, their owner."""

    before: np.ndarray
    owner: np.ndarray
    place: np.ndarray
    strings: int
    shared: np.ndarray | None = None  # symbols in common with the row above


def _transform(text: np.ndarray, ids: np.ndarray, at: int = 0) -> Transform:
    """Transform of strings of symbols above zero, each followed by a zero; terminators sort first, in string order."""
    ends = np.flatnonzero(text == 0)
    rank = text.astype(np.int64) + len(ends)
    rank[ends] = np.arange(len(ends))
    step, n = 1, len(text)
    while True:  # ranks of the first step symbols; terminators differ, so no comparison goes beyond one
        found, rank = np.unique(rank, return_inverse=True)
        if len(found) == n:
            break
        rank = rank * (n + 1)
        rank[:-step] += rank[step:] // (n + 1) + 1
        step *= 2
    order = np.argsort(rank)
    begins = np.concatenate([[0], ends[:-1] + 1]).astype(np.int64)
    before = np.concatenate([[0], text[:-1]]).astype(np.int32)
    owner = np.full(n, -1, np.int64)
    owner[begins] = ids
    return Transform(before[order], owner[order], order + at, len(ends))


def transform(strings: np.ndarray, ids: np.ndarray) -> Transform:
    """Transform of strings (n, depth) of symbols above zero, with common prefixes."""
    n, depth = strings.shape
    text = np.zeros((n, depth + 1), np.int32)
    text[:, :depth] = strings
    out, flat = _transform(text.ravel(), ids), np.concatenate([text.ravel(), [0]])
    shared, same = np.zeros(n * (depth + 1), np.int64), np.ones(max(0, n * (depth + 1) - 1), bool)
    for t in range(depth):
        a, b = (np.minimum(out.place[k] + t, len(flat) - 1) for k in (slice(None, -1), slice(1, None)))
        same &= (flat[a] == flat[b]) & (flat[a] > 0)
        shared[1:] += same
    out.shared = shared
    return out


def merge(a: Transform, b: Transform, depth: int) -> Transform:
    """Transform of both string sets, by refining their interleave once per symbol until it settles, ``depth`` times at most.

    ``shared`` is exact below ``depth`` and ``depth`` where at least so many symbols agree.
    """
    n, ends = len(a.before) + len(b.before), a.strings + b.strings
    from_b = np.zeros(n, bool)
    from_b[len(a.before) :] = True
    ends_from_b = np.zeros(ends, bool)
    ends_from_b[a.strings :] = True
    shared = np.full(n, depth, np.int64)
    block = np.zeros(n, np.int64)
    small = max(a.before.max(initial=0), b.before.max(initial=0)) < 1 << 16
    x, y = (t.before.astype(np.uint16 if small else np.int32) for t in (a, b))
    settled = False
    for t in range(depth + 1):
        symbol = np.empty(n, x.dtype)
        symbol[~from_b], symbol[from_b] = x, y
        moving = np.flatnonzero(symbol)
        order = moving[np.argsort(symbol[moving], kind="stable")]
        new = np.concatenate([ends_from_b, from_b[order]])
        edge = np.ones(n, bool)
        if len(order):
            edge[ends + 1 :] = (symbol[order][1:] != symbol[order][:-1]) | (block[order][1:] != block[order][:-1])
        np.minimum(shared, np.where(edge, t, depth), out=shared)
        settled = t > 0 and int(edge.sum()) == int(block[-1]) + 1 and np.array_equal(new, from_b)
        from_b, block = new, np.cumsum(edge) - 1
        if settled:
            break
    out = []
    for p, q in ((a.before, b.before), (a.owner, b.owner), (a.place, b.place)):
        both = np.empty(n, p.dtype)
        both[~from_b], both[from_b] = p, q
        out.append(both)
    return Transform(*out, ends, shared)


def merged(text: np.ndarray, size: int, depth: int = MAX_PASSES) -> Transform:
    """The transform of all strings (each followed by a zero), by merging those of shards of about ``size`` symbols."""
    ends = np.flatnonzero(text == 0) + 1
    shards = max(2, -(-len(text) // size))
    cuts = np.unique(np.concatenate([[0], np.searchsorted(ends, np.arange(1, shards) * len(text) // shards), [len(ends)]]))
    at = np.concatenate([[0], ends])
    parts = [_transform(text[at[i] : at[j]], np.arange(i, j), int(at[i])) for i, j in zip(cuts[:-1], cuts[1:])]
    if len(parts) == 1:  # a single string: merge it with none
        parts.append(Transform(*(np.empty(0, a.dtype) for a in (parts[0].before, parts[0].owner, parts[0].place)), 0))
    while len(parts) > 1:
        parts = [merge(parts[i], parts[i + 1], depth) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return parts[0]


def repeated(strings: np.ndarray, weight: np.ndarray, shard: int = SHARD_SYMBOLS) -> np.ndarray:
    """Whether each string (n, depth) occurs more than once, counting weights."""
    n, depth = strings.shape
    if not n:
        return np.zeros(0, bool)
    text = np.zeros((n, depth + 1), np.int32)
    text[:, :depth] = strings
    whole = merged(text.ravel(), shard, depth)
    interval = np.cumsum(whole.shared < depth)  # rows of one interval agree in the whole depth
    rows = np.flatnonzero(whole.owner >= 0)
    total = np.bincount(interval[rows], weights=weight[whole.owner[rows]])
    out = np.zeros(n, bool)
    out[whole.owner[rows]] = total[interval[rows]] > 1
    return out


def phrases(flat: np.ndarray, begins: np.ndarray, unit: Unit) -> tuple[np.ndarray, np.ndarray]:
    """(begin, name) of the phrases of the strings that begin at ``begins`` in ``flat``: cut where a gram hash is below the ``reach`` before it and not above the ``reach`` after it, so never inside a text of short period."""
    hashes, reach = Rolling(flat, 3), unit.reach
    is_cut = np.zeros(len(flat) + 1, bool)
    if len(flat) > unit.cut_gram + 2 * reach:
        grams = hashes.all_of(unit.cut_gram)
        low = _lowest(grams, reach)  # of reach values from each
        mid = grams[reach : len(grams) - reach]
        is_cut[reach : reach + len(mid)] = (mid < low[: len(mid)]) & (mid <= low[reach + 1 :][: len(mid)])
    is_cut[begins] = is_cut[len(flat)] = True
    cut = np.flatnonzero(is_cut)
    return cut[:-1], hashes.some(cut[:-1], cut[1:])


def interval_windows(flat: np.ndarray, begins: np.ndarray, windows: np.ndarray, weight: np.ndarray, unit: Unit, size: int = SHARD_SYMBOLS) -> np.ndarray:
    """Flags per unit of ``flat``: a window that starts there lies in a repeated interval of the merged transform."""
    at, names = phrases(flat, begins, unit)
    ranks = np.unique(names, return_inverse=True)[1].astype(np.int32) + 1
    home = np.searchsorted(begins, at, side="right") - 1  # the string of each phrase
    text = np.zeros(len(ranks) + len(begins), np.int32)
    text[np.arange(len(ranks)) + home] = ranks
    whole = merged(text, size)
    length = np.maximum(whole.shared, np.append(whole.shared[1:], 0))  # symbols in common with the nearest other row
    real = text[whole.place] > 0
    place, length = whole.place[real], length[real]
    stop = np.append(at, len(flat))
    string = np.searchsorted(np.flatnonzero(text == 0), place)
    begin_at = at[place - string]
    end_at = stop[place - string + length]
    edges = np.zeros(len(flat) + 1, np.int64)
    last = end_at - unit.depth  # the last window inside the common prefix
    good = last >= begin_at
    np.add.at(edges, begin_at[good], 1)
    np.add.at(edges, last[good] + 1, -1)
    many = weight > 1
    np.add.at(edges, begins[many], 1)
    np.add.at(edges, (begins + windows)[many], -1)
    return np.cumsum(edges[:-1]) > 0


def repeated_windows(contexts: list[np.ndarray], windows: np.ndarray, weight: np.ndarray, anchor: np.ndarray, unit: Unit) -> np.ndarray:
    """Flags of the windows of all contexts in turn: whether each occurs more than once, counting weights."""
    flat = np.concatenate(contexts)
    size = windows + unit.depth - 1
    begins = np.concatenate([[0], np.cumsum(size)[:-1]]).astype(np.int64)
    total = int(windows.sum())
    start = np.arange(total) - np.repeat(np.cumsum(windows) - windows, windows) + np.repeat(begins, windows)
    flags = interval_windows(flat, begins, windows, weight, unit)[start]
    group = np.unique(anchor, return_inverse=True)[1]
    owner = np.repeat(np.arange(len(windows)), windows)
    open_ = np.zeros(group.max(initial=-1) + 1, bool)
    open_[group[owner[~flags]]] = True
    left = np.flatnonzero(open_[group[owner]])
    if len(left):
        one, two = (Rolling(flat, seed).some(start[left], start[left] + unit.depth) for seed in (6, 7))
        order = np.lexsort((two, one))
        one, two = one[order], two[order]
        kind = np.cumsum(np.concatenate([[False], (one[1:] != one[:-1]) | (two[1:] != two[:-1])]))
        flags[left[order]] |= (np.bincount(kind, weights=weight[owner[left[order]]]) > 1)[kind]
    return flags


def _ranges(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edge = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1


def cover(ranges: list, depth: int = DEPTH) -> list[tuple[int, int]]:
    """Maximal spans [a, b) covered by windows whose first units lie in the ranges (both ends included)."""
    out: list[list[int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b + depth)
        else:
            out.append([a, b + depth])
    return [(a, b) for a, b in out]


def byte_spans(raw: bytes, ranges: list[tuple[int, int, int]], units: tuple[Unit, ...]) -> tuple[list[tuple[int, int]], list[int]]:
    """Maximal byte spans covered by the windows (unit number, first, last) of any unit, and the units covered per unit."""
    spans, counts = [], []
    for u, unit in enumerate(units):
        here = cover([(a, b) for k, a, b in ranges if k == u], unit.depth)
        counts.append(sum(b - a for a, b in here))
        if here and unit.wide:
            begin, stop, _ = words_of(raw)
            here = [(int(begin[a]), int(stop[b - 1])) for a, b in here]
        spans += here
    return cover([(a, b) for a, b in spans], 0), counts


def _runs(docs: DataFrame, id_col: str, text_col: str, units: tuple[Unit, ...]) -> DataFrame:
    import pyarrow as pa

    names = ["anchor", "c1", "c2", "first", "windows", "offset"]

    def run(batches):
        for big in batches:
            for s in range(0, big.num_rows, 500):
                batch = big.slice(s, 500)
                raws = [(t or "").encode("utf-8") for t in batch.column(2).to_pylist()]
                for u, unit in enumerate(units):
                    parts = runs_of_all(units_of_all(raws, unit), unit)
                    if not parts:
                        continue
                    take = pa.array(np.concatenate([p[0] for p in parts]))
                    cols = [np.concatenate([p[k] for p in parts]) for k in range(1, 7)]
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0).take(take), batch.column(1).take(take), pa.array(np.full(len(take), u, np.int32)), *(pa.array(c.view(np.int64)) for c in cols[:3]), *(pa.array(c.astype(np.int32)) for c in cols[3:])],
                        ["id", "th", "unit", *names])

    base = docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("th"), F.col(text_col).alias("text"))
    schema = T.StructType([T.StructField("id", docs.schema[id_col].dataType), T.StructField("th", T.LongType()), T.StructField("unit", T.IntegerType()), *(T.StructField(n, T.LongType()) for n in names[:3]), *(T.StructField(n, T.IntegerType()) for n in names[3:])])
    small_batches(docs.sparkSession)
    return base.mapInArrow(trimmed(run), schema)


def _contexts(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str, units: tuple[Unit, ...]) -> DataFrame:
    """The units of one copy of each wanted context."""
    import pyarrow as pa

    fields = ["unit", "anchor", "c1", "c2", "n", "windows", "offset", "hot"]
    key = F.struct(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("th"))  # a struct is never null, and may hold one
    texts = docs.select(key.alias("key"), F.col(text_col).alias("text")).groupBy("key").agg(F.first("text").alias("text"))  # equal rows give theirs once
    per_doc = wanted.groupBy(F.struct("rep.id", "rep.th").alias("key")).agg(F.collect_list(F.struct(*fields, "rep.first")).alias("want"))
    joined = per_doc.join(texts, "key").select("want", "text")

    def run(batches):
        for big in batches:
            for s in range(0, big.num_rows, 200):
                batch = big.slice(s, 200)
                want, place = batch.column(0).flatten(), batch.column(0).offsets.to_numpy()
                kind, first, windows = (want.field(k).to_numpy() for k in (0, 8, 5))
                data, place = [None] * len(want), place - place[0]
                for text, lo, hi in zip(batch.column(1).to_pylist(), place[:-1], place[1:]):
                    raw = text.encode("utf-8")
                    for u in np.unique(kind[lo:hi]).tolist():
                        here, depth = units_of(raw, units[u]), units[u].depth
                        for i in (np.flatnonzero(kind[lo:hi] == u) + lo).tolist():
                            data[i] = here[first[i] : first[i] + windows[i] - 1 + depth].tobytes()
                if len(want):
                    yield pa.RecordBatch.from_arrays([*(want.field(k) for k in range(8)), pa.array(data, pa.binary())], [*fields, "data"])

    return joined.mapInArrow(trimmed(run), "unit int, anchor bigint, c1 bigint, c2 bigint, n bigint, windows int, offset int, hot boolean, data binary")


def _per_unit(values: list[int]) -> F.Column:
    return F.element_at(F.array(*map(F.lit, values)), F.col("unit") + 1)


def _pieces(contexts: DataFrame, units: tuple[Unit, ...]) -> DataFrame:
    """Contexts, dealt by their anchor; those of crowded anchors in pieces of ``PIECE`` windows that lie alike from the anchor, dealt by the text all of these share."""
    depth, width = _per_unit([u.depth for u in units]), _per_unit([u.width for u in units])
    groups = F.sequence(F.floor((F.col("offset") - F.col("windows") + 1) / F.lit(PIECE)).cast("int"), F.floor(F.col("offset") / F.lit(PIECE)).cast("int"))
    part = contexts.withColumn("g", F.explode(F.when(F.col("hot"), groups).otherwise(F.array(F.lit(None).cast("int")))))
    first = F.col("offset") - F.col("g") * PIECE
    part = part.withColumn("skip", F.when(F.col("hot"), F.greatest(F.lit(0), first - (PIECE - 1))).otherwise(0)).withColumn(
        "k", F.when(F.col("hot"), F.least(F.col("windows") - 1, first) - F.col("skip") + 1).otherwise(F.col("windows")))
    common = F.substring("data", first * width + 1, (depth - PIECE + 1) * width)
    deal = F.when(F.col("hot"), F.xxhash64("unit", "anchor", "g", common)).otherwise(F.xxhash64("unit", "anchor"))
    return part.select(
        deal.alias("deal"), "unit", "anchor", "c1", "c2", "n", "skip", F.col("k").alias("windows"),
        F.when(F.col("hot"), F.substring("data", F.col("skip") * width + 1, (F.col("k") + depth - 1) * width)).otherwise(F.col("data")).alias("data"))


def _decide(contexts: DataFrame, bins: int, units: tuple[Unit, ...]) -> DataFrame:
    """(unit, anchor, c1, c2, a, b): ranges of repeated windows, counted from the context's first."""
    import pyarrow as pa

    dealt = _pieces(contexts, units)
    place = F.shiftright(F.shiftrightunsigned("deal", 33) * bins, 31)  # bins are ranges of the names of anchors, of equal width
    dealt = dealt.withColumn("bin", place * len(units) + F.col("unit"))

    def run(table):
        unit = units[table.column("unit")[0].as_py()]
        windows = table.column("windows").to_numpy()
        data = [np.frombuffer(d, np.uint64 if unit.wide else np.uint8) for d in table.column("data").to_pylist()]
        flags = repeated_windows(data, windows, table.column("n").to_numpy(), table.column("anchor").to_numpy(), unit)
        stop = np.cumsum(windows)
        inner = np.insert(flags, stop[:-1], False)  # a gap between contexts, so that no range crosses one
        a, b = _ranges(inner)
        row = np.searchsorted(stop + np.arange(len(stop)), a, side="right")
        shift = stop[row] - windows[row] + row - table.column("skip").to_numpy()[row]
        take = pa.array(row, pa.int64())
        return pa.table({c: table.column(c).take(take) for c in ("unit", "anchor", "c1", "c2")} | {"a": pa.array((a - shift).astype(np.int32)), "b": pa.array((b - shift).astype(np.int32))})

    return dealt.groupBy("bin").applyInArrow(run, "unit int, anchor bigint, c1 bigint, c2 bigint, a int, b int")


def repeated_ranges(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", units: tuple[Unit, ...] = (BYTES,), hot_contexts: int = HOT_CONTEXTS) -> DataFrame:
    """(id, th, unit, a, b): the windows that start at units a..b of a document occur elsewhere too."""
    keys = ["unit", "anchor", "c1", "c2"]
    runs, seen = checkpoint_counted(_runs(docs, id_col, text_col, units), codec="zstd")
    shared = durable(  # a table of its own, so that the join with it can split a hot anchor
        runs.groupBy("unit", "anchor").agg(F.count(F.lit(1)).alias("copies")).filter("copies > 1").select("unit", "anchor"), files=-(-seen["rows"] // ROWS_PER_FILE))
    kept, seen = checkpoint_counted(runs.join(shared, ["unit", "anchor"]), files=-(-seen["rows"] // ROWS_PER_FILE), codec="zstd")
    release(runs)
    release(shared)
    files = -(-seen["rows"] // ROWS_PER_FILE)
    distinct = durable(kept.groupBy(*keys, "windows", "offset").agg(
        F.count(F.lit(1)).alias("n"), F.min(F.struct("id", "th", "first")).alias("rep")), files=files)
    crowded = durable(distinct.groupBy("unit", "anchor").agg(F.count(F.lit(1)).alias("contexts")).filter(F.col("contexts") > hot_contexts).select("unit", "anchor", F.lit(True).alias("hot")), files=files)
    wanted = distinct.join(crowded, ["unit", "anchor"], "left").withColumn("hot", F.coalesce("hot", F.lit(False)))
    size = (F.col("windows") + _per_unit([u.depth for u in units])) * _per_unit([u.width for u in units])
    total = distinct.agg(F.coalesce(F.sum(size), F.lit(0))).first()[0]
    contexts = durable(_contexts(docs, wanted, id_col, text_col, units), codec="zstd")  # ends the shuffles behind it
    release(distinct)
    release(crowded)
    decided = durable(_decide(contexts, max(1, -(-int(total) // BIN_BYTES)), units))
    release(contexts)
    found = durable(kept.join(decided, keys).select("id", "th", "unit", (F.col("first") + F.col("a")).alias("a"), (F.col("first") + F.col("b")).alias("b")), files=files)
    release(kept)
    release(decided)
    return found


def remove_repeats(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_text: bool = True, units: tuple[Unit, ...] = (BYTES,),
    counted: tuple[Unit, ...] = (), hot_contexts: int = HOT_CONTEXTS,
) -> DataFrame:
    """(row struct without the text[, text], n_bytes, n_removed, n_spans, kept_sha256[, repeated_<unit> ..]) for every row.

    What repeats in any of ``units`` is removed; of each of ``counted`` the covered units are only
    counted. ``text`` holds the remaining bytes; characters of which a part was removed are left
    out of it.
    """
    import pyarrow as pa

    every = (*units, *counted)
    spans = repeated_ranges(docs, id_col, text_col, every, hot_contexts).groupBy(F.col("id").alias("sid"), F.col("th").alias("sth")).agg(
        F.collect_list(F.struct("unit", "a", "b")).alias("spans"))
    here = docs.select(
        F.struct(*(F.col(c) for c in docs.columns if c != text_col)).alias("row"), F.col(text_col).alias("text"),
        F.col(id_col).alias("id"), F.xxhash64(text_col).alias("th"))
    joined = here.join(spans, here["id"].eqNullSafe(spans["sid"]) & (here["th"] == spans["sth"]), "left").select("row", "text", "spans")
    extra = [f"repeated_{u.name}" for u in counted]

    def run(batches):
        for big in batches:
            for s in range(0, big.num_rows, 500):
                batch = big.slice(s, 500)
                out = []
                for text, spans in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                    raw, at, kept, gone = (text or "").encode("utf-8"), 0, [], 0
                    ranges = [(x["unit"], x["a"], x["b"]) for x in spans or ()]
                    removed, _ = byte_spans(raw, ranges, units)
                    told = [sum(b - a for a, b in cover([(a, b) for k, a, b in ranges if k == len(units) + i], u.depth)) for i, u in enumerate(counted)]
                    for a, b in removed:
                        kept.append(raw[at:a])
                        gone += b - a
                        at = b
                    rest = b"".join([*kept, raw[at:]])
                    out.append(((None if text is None else rest.decode("utf-8", "ignore"),) if keep_text else ()) + (len(raw), gone, len(removed), hashlib.sha256(rest).hexdigest(), *told))
                kinds = [pa.string()] * keep_text + [pa.int64(), pa.int64(), pa.int64(), pa.string()] + [pa.int64()] * len(extra)
                cols = zip(*out) if out else [[]] * len(kinds)
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds))], [f.name for f in schema])

    schema = T.StructType(
        [T.StructField("row", joined.schema["row"].dataType)] + [T.StructField("text", T.StringType())] * keep_text + [T.StructField(n, T.LongType()) for n in ("n_bytes", "n_removed", "n_spans")]
        + [T.StructField("kept_sha256", T.StringType())] + [T.StructField(n, T.LongType()) for n in extra])
    return joined.mapInArrow(trimmed(run), schema)


STEP = 500  # windows that the SQL check cuts from one piece of a text
ORACLE_SQL = f"""
WITH h AS (SELECT doc_id, row_number() OVER () AS r, lower(hex(encode(coalesce(text, '')))) AS x FROM documents),
n AS (SELECT *, len(x) // 2 AS size FROM h),
parts AS (SELECT r, p, substr(x, CAST(2 * p + 1 AS BIGINT), 2 * {STEP + DEPTH - 1}) AS x, least({STEP}, size - {DEPTH - 1} - p) AS k
          FROM (SELECT r, x, size, unnest(range(0, greatest(0, size - {DEPTH - 1}), {STEP})) AS p FROM n)),
windows AS (SELECT r, p + i AS s, md5_number(substr(x, CAST(2 * i + 1 AS BIGINT), {2 * DEPTH})) AS name FROM (SELECT r, p, x, unnest(range(0, k)) AS i FROM parts)),
again AS (SELECT name FROM windows GROUP BY name HAVING count(*) > 1),
hits AS (SELECT r, s FROM windows WHERE name IN (SELECT name FROM again)),
marked AS (SELECT r, s, CASE WHEN s - lag(s) OVER (PARTITION BY r ORDER BY s) <= {DEPTH} THEN 0 ELSE 1 END AS fresh FROM hits),
grouped AS (SELECT r, s, sum(fresh) OVER (PARTITION BY r ORDER BY s) AS g FROM marked),
spans AS (SELECT r, g, min(s) AS a, max(s) + {DEPTH} AS b FROM grouped GROUP BY r, g),
gaps AS (SELECT r, coalesce(lag(b) OVER (PARTITION BY r ORDER BY a), 0) AS a, a AS b FROM spans
         UNION ALL SELECT r, max(b), NULL FROM spans GROUP BY r),
kept AS (SELECT r, string_agg(substr(x, CAST(2 * a + 1 AS BIGINT), CAST(2 * (coalesce(b, size) - a) AS BIGINT)), '' ORDER BY a) AS y FROM gaps JOIN n USING (r) GROUP BY r),
lost AS (SELECT r, sum(b - a) AS n_removed, count(*) AS n_spans FROM spans GROUP BY r)
SELECT doc_id, CAST(size AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans,
       sha256(unhex(coalesce(y, x))) AS kept_sha256
FROM n LEFT JOIN lost USING (r) LEFT JOIN kept USING (r)
"""

PASSAGE_SQL = f"""
WITH t AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^ \\t\\n\\v\\f\\r]+') AS ws FROM documents),
w AS (SELECT r, s, md5_number(array_to_string(list_slice(ws, s + 1, s + {DEPTH_WORDS}), ' ')) AS name
      FROM (SELECT r, ws, unnest(range(0, greatest(0, len(ws) - {DEPTH_WORDS - 1}))) AS s FROM t)),
hits AS (SELECT r, s FROM w WHERE name IN (SELECT name FROM w GROUP BY name HAVING count(*) > 1)),
fresh AS (SELECT r, least({DEPTH_WORDS}, s - coalesce(lag(s) OVER (PARTITION BY r ORDER BY s), s - {DEPTH_WORDS})) AS n FROM hits)
SELECT doc_id, CAST(coalesce((SELECT sum(n) FROM fresh WHERE fresh.r = t.r), 0) AS BIGINT) AS repeated_words FROM t
"""
