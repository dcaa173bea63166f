"""Edges between ids that occur in one bucket, and their matching, without a row per pair of occurrences.

Points are (g, b, x, c): id x occurs in bucket b of group g with weight c. The edge of two ids of a group weighs the
sum of both weights over all pairs of their occurrences in common buckets. Ids are dealt to blocks; every pair of
blocks is one task's work, which sums its edges whole. So only points are shuffled, once per block, never pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkmatch.operators.dominant import mutual
from sparkmatch.plans.iterate import checkpoint_counted
from sparkmatch.storage import durable, release

BLOCK_POINTS, CHUNK, EXPLICIT_PAIRS = 750_000, 250_000, 5_000_000


def _dealt(points: DataFrame, block: int) -> DataFrame:
    """One row per id, group and pair of blocks (i, j) with the id's block k and its points."""
    p = points.select("g", "b", "x", "c").dropna()
    most = p.groupBy("g").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 1
    blocks = -(-most // block)
    lists = p.groupBy("g", "x").agg(F.collect_list(F.struct("b", "c")).alias("l"))
    k = F.pmod(F.xxhash64("x"), F.lit(blocks)).cast("int")
    each = lists.select("g", "x", F.transform("l", lambda z: z["b"].cast("long")).alias("b"), F.transform("l", lambda z: z["c"].cast("long")).alias("c"), k.alias("k"))
    each = each.withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    return each.select("g", "x", "b", "c", "k", F.least("k", "o").alias("i"), F.greatest("k", "o").alias("j"))


def _side(table: pa.Table, block: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Sorted ids of a block, and its points by id: (place of the id, bucket, weight)."""
    t = table.filter(pc.equal(table.column("k"), block)).sort_by("x").combine_chunks()
    flat = lambda c: pc.list_flatten(t.column(c)).to_numpy()
    size = pc.list_value_length(t.column("b")).to_numpy()
    return t.column("x").to_numpy(), np.repeat(np.arange(t.num_rows), size), flat("b"), flat("c")


def _meet(table: pa.Table, chunk: int) -> tuple[np.ndarray, np.ndarray, Iterator]:
    """Ids of both blocks, and parts of their edges as (place left, place right, weight); each edge lies in one part."""
    i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
    left = _side(table, i)
    right = left if i == j else _side(table, j)
    ids, lx, lb, lc = left
    order = np.argsort(right[2], kind="stable")
    rx, rb, rc, width = right[1][order], right[2][order], right[3][order], len(right[0])
    low = np.searchsorted(rb, lb)
    many = np.searchsorted(rb, lb, side="right") - low
    before = np.concatenate([[0], np.cumsum(many)])
    first = np.searchsorted(lx, np.arange(len(ids) + 1))  # an id's first point

    def expand(s: int, e: int, base: int) -> tuple[np.ndarray, np.ndarray]:
        n = many[s:e]
        at = np.repeat(np.arange(s, e), n)
        to = np.arange(before[e] - before[s]) + np.repeat(low[s:e] - (before[s:e] - before[s]), n)
        if i == j:
            keep = rx[to] > lx[at]
            at, to = at[keep], to[keep]
        return (lx[at] - base) * width + rx[to], lc[at] + rc[to]

    def parts() -> Iterator:
        a = 0
        while a < len(ids):
            z = int(np.searchsorted(before[first], before[first[a]] + chunk, side="right")) - 1
            z = min(len(ids), max(a + 1, z))
            s, e = int(first[a]), int(first[z])
            pairs, cells = int(before[e] - before[s]), (z - a) * width
            if pairs and cells > 8 * pairs and pairs <= chunk:
                key, w = expand(s, e, a)
                if len(key):
                    by = np.argsort(key, kind="stable")
                    key, w = key[by], w[by]
                    starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
                    key, w = key[starts], np.add.reduceat(w, starts)
            elif pairs:
                total = np.zeros(cells, np.int64)
                while s < e:
                    to = min(e, max(s + 1, int(np.searchsorted(before, before[s] + chunk, side="right")) - 1))
                    np.add.at(total, *expand(s, to, a))
                    s = to
                key = np.flatnonzero(total)
                w = total[key]
            if pairs and len(key):
                good = w > 0
                yield a + key[good] // width, key[good] % width, w[good]
            a = z

    return ids, right[0], parts()


def _per_blocks(points: DataFrame, task: Callable[[pa.Table], Iterator[dict]], columns: str, block: int) -> DataFrame:
    schema = f"g {dict(points.dtypes)['g']}, {columns}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        g = table.column("g")[0]
        for found in task(table):
            n = len(found["w"])
            yield pa.RecordBatch.from_pydict({"g": pa.repeat(g, n)} | {k: pa.array(v, pa.int64()) for k, v in found.items()})

    return _dealt(points, block).groupBy("g", "i", "j").applyInArrow(run, schema)


def edges(points: DataFrame, block: int = BLOCK_POINTS, chunk: int = CHUNK) -> DataFrame:
    """(g, u, v, w), u < v, of positive weight."""
    def task(table: pa.Table) -> Iterator[dict]:
        left, right, parts = _meet(table, chunk)
        for x, y, w in parts:
            a, b = left[x], right[y]
            yield {"u": np.minimum(a, b), "v": np.maximum(a, b), "w": w}

    return _per_blocks(points, task, "u bigint, v bigint, w bigint", block)


def pointers(points: DataFrame, block: int = BLOCK_POINTS, chunk: int = CHUNK) -> DataFrame:
    """(g, src, mate, w): each id's heaviest edge, equal ones by the larger id; of each pair of blocks only its ids' best leave the task."""
    def task(table: pa.Table) -> Iterator[dict]:
        left, right, parts = _meet(table, chunk)
        bits = max(len(left), len(right)).bit_length()
        best = np.zeros(len(left), np.int64), np.zeros(len(right), np.int64)
        for x, y, w in parts:
            if w.size and int(w.max()) >> (62 - bits):
                raise OverflowError("a weight does not fit beside the place of an id")
            np.maximum.at(best[0], x, w << bits | y)
            np.maximum.at(best[1], y, w << bits | x)
        for top, ids, others in ((best[0], left, right), (best[1], right, left)):
            at = np.flatnonzero(top)
            yield {"src": ids[at], "mate": others[top[at] & ((1 << bits) - 1)], "w": top[at] >> bits}

    best = _per_blocks(points, task, "src bigint, mate bigint, w bigint", block)
    return best.groupBy("g", "src").agg(F.max(F.struct("w", "mate")).alias("b")).select("g", "src", "b.mate", "b.w")


def matching(points: DataFrame, finish: Callable[[DataFrame], DataFrame], explicit: int = EXPLICIT_PAIRS, block: int = BLOCK_POINTS, chunk: int = CHUNK) -> DataFrame:
    """(g, u, v, w, round): the locally-dominant matching of every group under weight and ids.

    While more than ``explicit`` pairs of points meet, a round works from the points: an edge is summed anew instead of
    kept, and the points of matched ids leave. ``finish`` matches the edges (g, u, v, w) of the rest.
    """
    live, rounds, parts = durable(points.select("g", "b", "x", "c").dropna()), 0, []
    while True:
        n = F.col("n")
        pairs = live.groupBy("g", "b").agg(F.count(F.lit(1)).cast("double").alias("n")).agg(F.sum(n * (n - 1) / 2)).first()[0] or 0
        if pairs <= explicit:
            break
        rounds += 1
        ptr = durable(pointers(live, block, chunk))
        found, seen = checkpoint_counted(mutual(ptr, ("g",)).withColumn("round", F.lit(rounds)))
        release(ptr)
        if not seen["rows"]:
            release(live)
            live = None  # no edge of positive weight is left
            break
        ends = found.select("g", F.explode(F.array("u", "v")).alias("x"))
        rest = durable(live.join(ends, ["g", "x"], "left_anti").select("g", "b", "x", "c"))
        release(live)
        live = rest
        parts.append(found)
    if live is not None:
        last = finish(durable(edges(live, block, chunk)))
        parts.append(last.withColumn("round", F.col("round") + rounds))
    out = None
    for p in parts:
        p = p.select("g", "u", "v", "w", F.col("round").cast("int").alias("round"))
        out = p if out is None else out.unionByName(p)
    return out if out is not None else points.select("g", F.col("x").cast("long").alias("u"), F.col("x").cast("long").alias("v"), F.col("c").cast("long").alias("w"), F.lit(0).alias("round")).limit(0)
