"""Embedding near-dedup on a robust-pruned flat graph.

Equal vectors collapse to one with a weight first, so a group of copies costs one vertex whatever its size.
1. Centres are fitted on a bounded sample (``SAMPLE`` vectors; ``MAX_CENTRES`` centres, in two levels
   above ``FLAT_CENTRES``); every vector joins its ``OVERLAP`` nearest clusters, so clusters overlap.
   A cluster above ``SHARD`` members is dealt into blocks by hash and each pair of blocks is a shard,
   so no task holds more than a bounded number of vectors and every two members of a cluster meet.
2. Each shard builds a graph by insertion in batches: the vertices that a greedy search from the
   medoid meets on its way, and the batch itself, are a vector's candidates; they are thinned by
   robust pruning (a candidate is dropped if a kept one is closer to it by the factor ``ALPHA``)
   and linked both ways. A second pass searches the whole graph again. The lists of a vector from
   all its shards are united.
3. Each shard searches its members over the united lists, from the medoid and the member itself:
   best-first with a beam, expanding every vertex in range until nothing in range is left.
   Similarities are computed for visited vertices only.
4. The links found make groups inside the shard. The members of a group are compared with each
   other by cosine in double precision, which verifies links and completes their count. A pair is
   counted in one shard only (the smallest cluster that both joined), so counts add up without
   sending pairs; a spanning forest of the links leaves the shard for the components.
5. A sample of vectors, half of them linked ones, is compared with all rows. It grows until it
   holds ``LINKS_WANTED`` links or the table ends. Below ``RECALL`` the clusters overlap more and the
   search runs again; if the last overlap stays below ``MIN_RECALL`` the operator raises.

Cases: vectors that are null, empty, zero or hold null or non-finite components link with nothing;
vectors of different length never link; equal ids with equal or different vectors are vectors of
their own and share their id's row values only by coincidence; a null id never becomes a component
id unless its component has no other; extra columns are not read; an empty table gives an empty one.
"""

from __future__ import annotations

import logging

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sparkmatch.llm.workers import hash_sample
from sparkmatch.operators.components import components
from sparkmatch.storage import durable, release

THRESHOLD, OVERLAP, SHARD, FLAT_CENTRES, MAX_CENTRES, SAMPLE = 0.9, 3, 8192, 1024, 65_536, 100_000
DEGREE, ALPHA, BEAM, SLACK, BATCH, STEP = 24, 1.2, 32, 0.08, 256, 4
AUDITED, LINKS_WANTED, RECALL, MIN_RECALL = 1000, 100, 0.98, 0.9
_log = logging.getLogger(__name__)


def centres_of(sample: np.ndarray, k: int, rounds: int = 6, seed: int = 5) -> np.ndarray:
    """Spherical k-means centres of unit vectors."""
    rng = np.random.default_rng(seed)
    c = sample[rng.permutation(len(sample))[:k]].copy()
    for _ in range(rounds):
        own = np.concatenate([(sample[i : i + 8192] @ c.T).argmax(axis=1) for i in range(0, len(sample), 8192)])
        total = np.zeros_like(c)
        np.add.at(total, own, sample)
        size = np.linalg.norm(total, axis=1, keepdims=True)
        c = np.where(size > 1e-12, total / np.maximum(size, 1e-12), c)
    return c


class Centres:
    """Cluster centres, flat or in two levels; the nearest are found without visiting all centres of the second."""

    def __init__(self, sample: np.ndarray, k: int, flat: int = FLAT_CENTRES):
        if k <= flat:
            self.top, self.groups = None, [centres_of(sample, k)]
        else:
            self.top = centres_of(sample, int(np.ceil(np.sqrt(k))))
            own = (sample @ self.top.T).argmax(axis=1)
            share = np.maximum(1, np.round(np.bincount(own, minlength=len(self.top)) * k / len(sample))).astype(int)
            self.groups = [centres_of(sample[own == g], n) if (own == g).any() else self.top[g : g + 1] for g, n in enumerate(share.tolist())]
        self.base = np.cumsum([0, *map(len, self.groups)])

    def nearest(self, x: np.ndarray, count: int, visit: int = 8) -> np.ndarray:
        """(n, count) numbers of the nearest centres, sorted; fewer where there are fewer."""
        count = min(count, int(self.base[-1]))
        if self.top is None:
            return np.sort(np.argpartition(-(x @ self.groups[0].T), count - 1, axis=1)[:, :count], axis=1)
        visit = min(max(visit, count), len(self.groups))
        near = np.argpartition(-(x @ self.top.T), visit - 1, axis=1)[:, :visit]
        best, score = np.full((len(x), count), -1, np.int64), np.full((len(x), count), -3.0)
        for g in np.unique(near):
            rows = np.flatnonzero((near == g).any(axis=1))
            s = np.concatenate([score[rows], x[rows] @ self.groups[g].T], axis=1)
            c = np.concatenate([best[rows], np.broadcast_to(self.base[g] + np.arange(len(self.groups[g])), (len(rows), len(self.groups[g])))], axis=1)
            keep = np.argpartition(-s, count - 1, axis=1)[:, :count]
            best[rows], score[rows] = np.take_along_axis(c, keep, 1), np.take_along_axis(s, keep, 1)
        return np.sort(best, axis=1)


def robust_prune(x: np.ndarray, rows: np.ndarray, cand: np.ndarray, sims: np.ndarray, degree: int = DEGREE) -> np.ndarray:
    """(len(rows), degree) out-neighbours of rows among cand (-1: none), the closest first; sims are the similarities of row and candidate."""
    order = np.argsort(np.where(cand >= 0, -sims, np.inf), axis=1, kind="stable")
    cand, sims = np.take_along_axis(cand, order, 1), np.take_along_axis(sims, order, 1)
    v = x[cand]
    among = np.sqrt(np.maximum(0, 2 - 2 * np.matmul(v, v.transpose(0, 2, 1))))
    d = np.sqrt(np.maximum(0, 2 - 2 * sims))
    alive, own = (cand >= 0) & (cand != rows[:, None]), np.arange(len(rows))
    out = np.full((len(rows), degree), -1, np.int64)
    for k in range(degree):
        best = alive.argmax(axis=1)
        live = np.flatnonzero(alive[own, best])
        if not len(live):
            break
        at = best[live]
        out[live, k] = cand[live, at]
        alive[live] &= (ALPHA * among[live, at] > d[live]) & (cand[live] != cand[live, at][:, None])
    return out


def greedy(x: np.ndarray, lists: np.ndarray, queries: np.ndarray, entries: np.ndarray, reach: float, beam: int = BEAM) -> tuple[np.ndarray, ...]:
    """Best-first searches in a beam that also expand everything above ``reach``.

    ``lists`` (n, any) holds neighbours, -1 where there are fewer; ``entries`` (queries, any) where
    each search begins. Returns query number and vertex of what was visited above ``reach``, then
    the vertices (queries, beam) of the last beams, -1 where there are fewer, and their similarities.
    """
    b, n = len(queries), len(x)
    seen, turn = np.zeros(b * n, bool), np.zeros(b * n, np.int32)
    top_v, top_s, top_open = np.full((b, beam), -1, np.int64), np.full((b, beam), -3, x.dtype), np.zeros((b, beam), bool)
    q, v = np.repeat(np.arange(b), entries.shape[1]), entries.ravel()
    in_reach = []
    while True:
        key = q * n + v
        fresh = np.flatnonzero((v >= 0) & ~seen[key])
        key = key[fresh]
        turn[key] = np.arange(len(key))
        once = turn[key] == np.arange(len(key))  # of equal ones the last
        q, v, key = q[fresh][once], v[fresh][once], key[once]
        seen[key] = True
        s = np.einsum("ij,ij->i", queries[q], x[v])
        far_q = far_v = np.empty(0, np.int64)  # in reach, but no longer in the beam
        if len(q):
            near = s >= reach
            in_reach.append((q[near], v[near]))
            count = np.bincount(q, minlength=b)
            width = int(count.max())
            col = np.arange(len(q)) - np.repeat(np.cumsum(count) - count, count)
            new_v, new_s = np.full((b, width), -1, np.int64), np.full((b, width), -3, x.dtype)
            new_v[q, col], new_s[q, col] = v, s
            both_v, both_s, both_open = (np.concatenate(pair, axis=1) for pair in ((top_v, new_v), (top_s, new_s), (top_open, new_v >= 0)))
            order = np.argpartition(-both_s, beam - 1, axis=1) if width else np.broadcast_to(np.arange(beam), (b, beam))
            out = order[:, beam:]
            far = np.nonzero(np.take_along_axis(both_open, out, 1) & (np.take_along_axis(both_s, out, 1) >= reach))
            far_q, far_v = far[0], np.take_along_axis(both_v, out, 1)[far]
            order = order[:, :beam]
            order = np.take_along_axis(order, np.argsort(-np.take_along_axis(both_s, order, 1), axis=1), 1)
            top_v, top_s, top_open = (np.take_along_axis(a, order, 1) for a in (both_v, both_s, both_open))
        r, c = np.nonzero(top_open & ((np.cumsum(top_open, axis=1) <= STEP) | (top_s >= reach)))
        top_open[r, c] = False
        grow_q, grow_v = np.concatenate([r, far_q]), np.concatenate([top_v[r, c], far_v])
        if not len(grow_q):
            break
        if len(far_q):
            order = np.argsort(grow_q, kind="stable")
            grow_q, grow_v = grow_q[order], grow_v[order]
        around = lists[grow_v]
        q, v = np.repeat(grow_q, around.shape[1]), around.ravel()
    return *map(np.concatenate, zip(*in_reach)), top_v, top_s


def medoid(x: np.ndarray) -> int:
    return int((x @ x.mean(axis=0)).argmax())


def _link_back(x: np.ndarray, lists: np.ndarray, rows: np.ndarray) -> None:
    """Add the reverse of the rows' edges; a list that overflows is pruned."""
    src = np.repeat(rows, lists.shape[1])
    dst = lists[rows].ravel()
    src, dst = src[dst >= 0], dst[dst >= 0]
    fresh = ~(lists[dst] == src[:, None]).any(axis=1)
    src, dst = src[fresh], dst[fresh]
    if not len(src):
        return
    order = np.lexsort((-np.einsum("ij,ij->i", x[src], x[dst]), dst))
    src, dst = src[order], dst[order]
    to, size = np.unique(dst, return_counts=True)
    col = np.arange(len(dst)) - np.repeat(np.cumsum(size) - size, size)
    width = lists.shape[1]
    take = col < width
    more = np.full((len(to), width), -1, np.int64)
    more[np.repeat(np.arange(len(to)), size)[take], col[take]] = src[take]
    both = np.concatenate([lists[to], more], axis=1)
    full = (both >= 0).sum(axis=1) > width
    packed = np.take_along_axis(both, np.argsort(both < 0, axis=1, kind="stable"), 1)[:, :width]
    for i in range(0, len(to), BATCH):
        part = np.flatnonzero(full[i : i + BATCH]) + i
        if len(part):
            cand = both[part]
            packed[part] = -1
            packed[part, :DEGREE] = robust_prune(x, to[part], cand, np.einsum("ij,ikj->ik", x[to[part]], x[cand]))
    lists[to] = packed


def build(x: np.ndarray, seed: int = 5, passes: int = 2) -> np.ndarray:
    """Neighbour lists (n, 2 * DEGREE) of a flat graph over unit vectors, by insertion in batches and a second pass over all."""
    n = len(x)
    lists = np.full((n, 2 * DEGREE), -1, np.int64)
    order, start = np.random.default_rng(seed).permutation(n), medoid(x)
    order = np.concatenate([[start], order[order != start]])
    for turn in range(passes):
        done = 0
        while done < n:
            rows = order[done : done + (BATCH if turn else min(BATCH, max(32, done)))]
            _, _, cand, sims = greedy(x, lists, x[rows], np.full((len(rows), 1), start), 2.0)
            block = x[rows] @ x[rows].T
            near = np.argpartition(-block, min(BEAM, len(rows)) - 1, axis=1)[:, :BEAM]
            cand, sims = np.concatenate([cand, rows[near]], axis=1), np.concatenate([sims, np.take_along_axis(block, near, 1)], axis=1)
            if turn:
                old = lists[rows]
                cand, sims = np.concatenate([cand, old], axis=1), np.concatenate([sims, np.einsum("ij,ikj->ik", x[rows], x[old])], axis=1)
            lists[rows] = -1
            lists[rows, :DEGREE] = robust_prune(x, rows, cand, sims)
            _link_back(x, lists, rows)
            done += len(rows)
    return lists


def range_links(x: np.ndarray, lists: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """(a, b), a < b: vertices met by the searches of all vertices whose similarity reaches the threshold less a rounding margin."""
    start, found = medoid(x), [np.empty(0, np.int64)]
    n = len(x)
    for i in range(0, n, BATCH):
        rows = np.arange(i, min(n, i + BATCH))
        q, v, _, _ = greedy(x, lists, x[rows], np.stack([np.full(len(rows), start), rows], axis=1), threshold - SLACK)
        q, v = q[v != rows[q]], v[v != rows[q]]
        near = np.einsum("ij,ij->i", x[rows[q]], x[v]) >= threshold - 1e-4
        a, b = rows[q[near]], v[near]
        found.append(np.unique(np.minimum(a, b) * n + np.maximum(a, b)))
    pairs = np.unique(np.concatenate(found))
    return pairs // n, pairs % n


def _first_common(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    same = a[:, :, None] == b[:, None, :]
    return np.where(same, a[:, :, None], np.iinfo(np.int32).max).min(axis=(1, 2))


def _prepared(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    v = F.col("v")
    good = v.isNotNull() & (F.size(v) > 0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(v, lambda x: x != 0)
    base = vectors.select(F.monotonically_increasing_id().alias("uid"), F.col(id_col).alias("vid"), F.col(vector_col).cast("array<double>").alias("v"))
    return base.select("uid", "vid", F.when(good, v).alias("v"))


def _normal(m: np.ndarray) -> np.ndarray:
    m = m / np.abs(m).max(axis=1, keepdims=True)
    return m / np.linalg.norm(m, axis=1, keepdims=True)


def _unit(column) -> np.ndarray:
    """Unit vectors of an Arrow column of lists of one length."""
    flat = column.combine_chunks() if hasattr(column, "combine_chunks") else column
    return _normal(flat.flatten().to_numpy(zero_copy_only=False).reshape(len(flat), -1))


def _members(good: DataFrame, overlap: int) -> DataFrame:
    """(uid, v, weight, size, clusters): clusters sorted; cluster numbers are per vector length."""
    import pyarrow as pa

    centres: dict[int, Centres] = {}
    for row in good.groupBy(F.size("v").alias("size")).count().orderBy(F.desc("count")).limit(64).collect():  # rarer lengths are one cluster each
        n = int(row["count"])
        k = 1 if n <= SHARD else min(MAX_CENTRES, -(-2 * n * overlap // SHARD))  # so that clusters fill half a shard
        sample = hash_sample(good.filter(F.size("v") == row["size"]), F.xxhash64("uid"), ["v"], min(SAMPLE, 24 * k))
        centres[row["size"]] = Centres(_normal(np.array(sorted(r["v"] for r in sample.collect()), np.float64)), k)

    def run(batches):
        for batch in batches:
            column = batch.column(1)
            sizes, clusters = np.diff(column.offsets.to_numpy()), [None] * len(column)
            for size in np.unique(sizes).tolist():
                at = np.flatnonzero(sizes == size)
                near = centres[size].nearest(_unit(column.take(pa.array(at))), overlap).tolist() if size in centres else [[0]] * len(at)
                for i, c in zip(at.tolist(), near):
                    clusters[i] = c
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(sizes, pa.int32()), pa.array(clusters, pa.list_(pa.int32()))], ["uid", "v", "weight", "size", "clusters"])

    return good.select("uid", "v", "weight").mapInArrow(run, "uid bigint, v array<double>, weight bigint, size int, clusters array<int>")


def _shards(members: DataFrame) -> DataFrame:
    """A row per vector and shard; blocks i and j of a cluster meet in shard (size, cluster, i, j)."""
    rows = members.withColumn("cluster", F.explode("clusters"))
    blocks = rows.groupBy("size", "cluster").agg(F.ceil(F.count(F.lit(1)) / SHARD).alias("m"))
    dealt = rows.join(blocks, ["size", "cluster"]).withColumn("block", F.pmod(F.xxhash64("uid", "cluster"), F.col("m")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), (F.col("m") - 1).cast("int")))
    return dealt.withColumn("other", other).select(
        "uid", "v", "weight", "clusters", "block", F.struct("size", "cluster", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j")).alias("shard"))


def build_graph(shards: DataFrame) -> DataFrame:
    """(uid, near): the united neighbour lists of all shards' robust-pruned graphs."""
    import pyarrow as pa

    def run(table):
        x, uid = _unit(table.column("v")).astype(np.float32), table.column("uid").to_numpy()
        lists = build(x)
        return pa.table({"uid": uid, "near": pa.array([uid[p[p >= 0]] for p in lists], pa.list_(pa.int64()))})

    return shards.groupBy("shard").applyInArrow(run, "uid bigint, near array<bigint>").groupBy("uid").agg(
        F.array_distinct(F.flatten(F.collect_list("near"))).alias("near"))


def _local_lists(uid: np.ndarray, near) -> np.ndarray:
    """Neighbour lists of uids (an Arrow column) as padded places in ``uid``; neighbours of other shards are left out."""
    column = near.combine_chunks() if hasattr(near, "combine_chunks") else near
    size = np.diff(column.offsets.to_numpy())
    owner, flat = np.repeat(np.arange(len(uid)), size), column.flatten().to_numpy()
    order = np.argsort(uid)
    at = np.minimum(np.searchsorted(uid[order], flat), len(uid) - 1)
    here = uid[order][at] == flat
    owner, place = owner[here], order[at[here]]
    count = np.bincount(owner, minlength=len(uid))
    lists = np.full((len(uid), max(1, int(count.max(initial=0)))), -1, np.int64)
    lists[owner, np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count)] = place
    return lists


def _search(shards: DataFrame, threshold: float) -> DataFrame:
    """(uid, n, k, root): links owned by the shard (n: a linked vector counts with its weight), and the smallest linked member to hook to."""
    import pyarrow as pa

    from sparkmatch.llm.golay_simhash import forest

    def run(table):
        x, uid = _unit(table.column("v")), table.column("uid").to_numpy()
        n = len(uid)
        group = forest(*range_links(x.astype(np.float32), _local_lists(uid, table.column("near")), threshold), np.arange(n))
        clusters, block, shard = table.column("clusters").combine_chunks(), table.column("block").to_numpy(), table.column("shard")[0].as_py()
        clusters = clusters.flatten().to_numpy().reshape(n, -1)
        weight, count, single = table.column("weight").to_numpy(), np.zeros(n, np.int64), np.zeros(n, np.int64)
        order = np.argsort(group, kind="stable")
        ends = np.append(np.flatnonzero(np.diff(group[order])) + 1, n)
        rank = np.empty(n, np.int64)
        rank[np.argsort(uid)] = np.arange(n)  # labels are of the smallest uid
        label = np.arange(n)
        for lo, hi in zip(np.concatenate([[0], ends[:-1]]), ends):
            members = order[lo:hi]
            for s in range(0, len(members) if hi - lo > 1 else 0, 1024):
                a, b = np.nonzero(x[members[s : s + 1024]] @ x[members].T >= threshold)
                a, b = members[s + a], members[b]
                a, b = a[rank[a] < rank[b]], b[rank[a] < rank[b]]
                label = forest(rank[a], rank[b], label)
                mine = (np.minimum(block[a], block[b]) == shard["i"]) & (np.maximum(block[a], block[b]) == shard["j"])
                for c in range(0, len(a), 200_000):
                    mine[c : c + 200_000] &= _first_common(clusters[a[c : c + 200_000]], clusters[b[c : c + 200_000]]) == shard["cluster"]
                a, b = a[mine], b[mine]
                np.add.at(count, a, weight[b])
                np.add.at(count, b, weight[a])
                single += np.bincount(a, minlength=n) + np.bincount(b, minlength=n)
        return pa.table({"uid": uid, "n": pa.array(count, pa.int64()), "k": pa.array(single, pa.int64()), "root": np.sort(uid)[label[rank]]})

    return shards.groupBy("shard").applyInArrow(run, "uid bigint, n bigint, k bigint, root bigint")


def audit(distinct: DataFrame, counts: DataFrame, threshold: float, size: int = AUDITED) -> tuple[int, int]:
    """(links found, links there are) of at most ``size`` vectors and as many linked ones, each compared with every vector."""
    import pyarrow as pa

    counted = distinct.join(counts, "uid", "left").select("uid", "v", F.coalesce("k", F.lit(0)).alias("k"))
    key = F.xxhash64(F.lit(3), "uid")
    picked = {r["uid"]: r for df in (counted, counted.filter("k > 0")) for r in hash_sample(df, key, ["uid", "v", "k"], size).collect()}
    by_size: dict[int, list] = {}
    for r in picked.values():
        by_size.setdefault(len(r["v"]), []).append(r)
    tests = {k: (np.array([r["uid"] for r in rows]), _normal(np.array([r["v"] for r in rows]))) for k, rows in by_size.items()}

    def run(batches):
        for batch in batches:
            column = batch.column(1)
            sizes = np.diff(column.offsets.to_numpy())
            for k, (uid, m) in tests.items():
                at = np.flatnonzero(sizes == k)
                if len(at):
                    x = _unit(column.take(pa.array(at)))
                    yield pa.RecordBatch.from_arrays([pa.array(uid), pa.array((x @ m.T >= threshold).sum(axis=0))], ["uid", "n"])

    met = distinct.select("uid", "v").mapInArrow(run, "uid bigint, n bigint").groupBy("uid").agg(F.sum("n").alias("n")).collect()
    there = {r["uid"]: r["n"] - 1 for r in met}  # without itself
    return sum(min(r["k"], there[u]) for u, r in picked.items()), sum(there.values())


def near_vectors(
    vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", threshold: float = THRESHOLD, overlap: int = OVERLAP,
    report: dict | None = None,
) -> DataFrame:
    """(vec_id, n_links, component_id, kept): a row for each row of ``vectors``.

    ``report`` receives the audit of the run that was kept: overlap, vectors asked for, links found and links there are.
    """
    base = durable(_prepared(vectors, id_col, vector_col))
    good = base.filter("v is not null")
    distinct = durable(good.groupBy("v").agg(F.min("uid").alias("uid"), F.count(F.lit(1)).alias("weight")))
    total, most = distinct.count(), 4 * overlap
    while True:
        members = durable(_members(distinct, overlap))
        shards = durable(_shards(members))
        graph = durable(build_graph(shards))
        found = durable(_search(shards.join(graph, "uid"), threshold))
        for df in (members, shards, graph):
            release(df)
        counts = durable(found.groupBy("uid").agg(F.sum("n").alias("n_links"), F.sum("k").alias("k")))
        size = AUDITED
        hit, there = audit(distinct, counts, threshold, size)
        while there < LINKS_WANTED and size < min(total, 16 * AUDITED):
            size *= 4
            hit, there = audit(distinct, counts, threshold, size)
        _log.info("overlap %d: %d of %d links of a sample of %d vectors", overlap, hit, there, size)
        if hit >= RECALL * there or overlap >= most:
            break
        overlap *= 2
        release(found)
        release(counts)
    if hit < MIN_RECALL * there:
        raise RuntimeError(f"only {hit} of {there} audited links were found with {overlap} clusters a vector")
    if report is not None:
        report.update(overlap=overlap, asked=size, found=hit, there=there)
    labels = components(found.filter("uid <> root").select(F.col("root").alias("u"), F.col("uid").alias("v")))
    classes = durable(
        distinct.join(counts, "uid", "left").join(labels, F.col("uid") == F.col("vid"), "left")
        .select("v", (F.coalesce("n_links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("label", "uid").alias("label")))
    alone = base.filter("v is null").select("vid", F.lit(0).cast("long").alias("n_links"), F.col("uid").alias("label"))
    named = durable(good.join(classes, "v").select("vid", "n_links", "label").union(alone))
    for df in (found, counts, classes, distinct, base):
        release(df)
    lowest = durable(named.groupBy("label").agg(F.min("vid").alias("component_id")))
    return named.join(lowest, "label").select(
        F.col("vid").alias("vec_id"), "n_links", "component_id", F.col("vid").eqNullSafe(F.col("component_id")).alias("kept"))


ORACLE_SQL = f"""
WITH RECURSIVE v AS MATERIALIZED (
  SELECT row_number() OVER () AS r, vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
good AS MATERIALIZED (
  SELECT r, vec_id, e, len(e) AS k, sqrt(list_sum(list_transform(e, lambda x: x * x))) AS norm FROM v
  WHERE len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
links AS MATERIALIZED (
  SELECT a.r AS x, b.r AS y FROM good a JOIN good b ON a.r < b.r AND a.k = b.k
  WHERE a.norm > 0 AND b.norm > 0 AND list_dot_product(a.e, b.e) / (a.norm * b.norm) >= {THRESHOLD}),
both_ways AS MATERIALIZED (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach(r, y) AS (SELECT r, r FROM v UNION SELECT reach.r, both_ways.y FROM reach JOIN both_ways ON both_ways.x = reach.y),
lowest AS (SELECT reach.r, min(v.vec_id) AS component_id FROM reach JOIN v ON v.r = reach.y GROUP BY reach.r),
degree AS (SELECT x AS r, count(*) AS n FROM both_ways GROUP BY x)
SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, component_id, vec_id IS NOT DISTINCT FROM component_id AS kept
FROM v JOIN lowest USING (r) LEFT JOIN degree USING (r)
"""
