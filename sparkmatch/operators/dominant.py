"""Locally-dominant matching in bulk rounds.

Every vertex with a live arc points at its heaviest candidate; edges whose ends point at each
other join the matching; arcs at matched ends leave. With a strict total order on edges the result
is unique and equals the sorted greedy matching, whatever the partitioning. Per round the arcs are
scanned once into a hash aggregate with map-side combine (so a hub's arcs shrink to one row per
task before the shuffle), the pointers meet themselves, and the matched ends prune both sides.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkmatch.functions.ties import priority
from sparkmatch.operators import kernels
from sparkmatch.operators.canonical import arcs as to_arcs
from sparkmatch.plans import planner
from sparkmatch.plans.iterate import Progress, checkpoint_counted
from sparkmatch.storage import durable, release

TAIL_EDGES = 20_000
SERIAL_EDGES = 1_000_000


def pointers(arcs: DataFrame, kind: str = "struct", keys: tuple[str, ...] = ()) -> DataFrame:
    """(src, mate, w): each vertex's heaviest candidate. ``kind`` packs the order into one value."""
    if kind == "struct":
        best = F.max(F.struct("w", "t", "dst"))
        return arcs.groupBy(*keys, "src").agg(best.alias("b")).select(*keys, "src", F.col("b.dst").alias("mate"), F.col("b.w").alias("w"))
    p = arcs.select(*keys, "src", "dst", "w", priority(kind).alias("p"))
    return p.groupBy(*keys, "src").agg(F.max_by("dst", "p").alias("mate"), F.max("w").alias("w"))


def pointers_two_pass(arcs: DataFrame) -> DataFrame:
    """The same by repeated maxima: weight, then tie, then id, each a hash aggregate on the survivors."""
    left = arcs
    for c in ("w", "t"):
        top = left.groupBy("src").agg(F.max(c).alias("top")).withColumnRenamed("src", "k")
        left = left.join(top, (F.col("src") == F.col("k")) & (F.col(c) == F.col("top"))).drop("k", "top")
    return left.groupBy("src").agg(F.max("dst").alias("mate"), F.max("w").alias("w"))


def mutual(ptr: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """(u, v, w): pairs that point at each other."""
    a = ptr.filter("src < mate").select(*keys, F.col("src").alias("u"), F.col("mate").alias("v"), "w")
    b = ptr.filter("src > mate").select(*keys, F.col("mate").alias("u"), F.col("src").alias("v"))
    return a.join(b, [*keys, "u", "v"])


def prune(arcs: DataFrame, matched: DataFrame, how: str = "shuffle", keys: tuple[str, ...] = ()) -> DataFrame:
    """Arcs whose ends are both unmatched."""
    ends = matched.select(*keys, F.explode(F.array("u", "v")).alias("x"))
    if how == "broadcast":
        ends = F.broadcast(ends)
    for side in ("src", "dst"):
        arcs = arcs.join(ends.withColumnRenamed("x", side), [*keys, side], "left_anti")
    return arcs


def _one_task(edges: DataFrame, run, columns: str, limit: int) -> DataFrame:
    """Send at most ``limit`` edges (u, v, w, t1, t2) to one task."""
    import pyarrow as pa

    n = edges.limit(limit + 1).count()
    if n > limit:
        raise ValueError(f"more than {limit} edges for one task")

    def task(table: pa.Table) -> pa.Table:
        col = lambda c: table.column(c).to_numpy()
        import numpy as np

        u, v, w, t = col("u"), col("v"), col("w"), np.stack([col("t1"), col("t2")], 1)
        return pa.table(run(u, v, w, kernels.ranks(u, v, w, t)))

    return edges.groupBy(F.lit(0).alias("one")).applyInArrow(task, columns)


def _weight_type(edges: DataFrame) -> str:
    return dict(edges.dtypes)["w"]


def greedy_matching(edges: DataFrame, tie: str = "id", max_edges: int = SERIAL_EDGES) -> DataFrame:
    """(u, v, w): visit edges from the heaviest on, take each whose ends are both free.

    The visit runs in one task. Of more than ``max_edges`` edges, those that precede all their neighbours are taken
    first, round by round over all tasks (the visit takes them whatever else it meets), until the rest fits.
    """
    def visit(live, rounds, limit):
        def run(u, v, w, rank):
            hit = kernels.greedy(u, v, rank)
            return {"u": u[hit], "v": v[hit], "w": w[hit]}

        return _one_task(live, run, f"u bigint, v bigint, w {_weight_type(live)}", limit).withColumn("round", F.lit(rounds + 1))

    return dominant_matching(edges, tie, tail_edges=max_edges, finish=visit).select("u", "v", "w")


def serial_dominant(edges: DataFrame, tie: str = "id", max_edges: int = SERIAL_EDGES) -> DataFrame:
    """(u, v, w, pointer_sets): pointer phase, then a worklist of matched vertices' neighbours.

    Both run in one task, over what is left once rounds over all tasks have brought the live edges down to
    ``max_edges``. Edges of those rounds have no pointer_sets.
    """
    import numpy as np

    sets_of: list[DataFrame] = []

    def work(live, rounds, limit):
        def run(u, v, w, rank):
            hit, sets = kernels.pointer_worklist(u, v, rank)
            return {"u": u[hit], "v": v[hit], "w": w[hit], "pointer_sets": np.full(hit.sum(), sets)}

        sets_of.append(durable(_one_task(live, run, f"u bigint, v bigint, w {_weight_type(live)}, pointer_sets bigint", limit)))
        return sets_of[0].drop("pointer_sets").withColumn("round", F.lit(rounds + 1))

    got = dominant_matching(edges, tie, tail_edges=max_edges, finish=work)
    if not sets_of:
        return got.select("u", "v", "w", F.lit(None).cast("bigint").alias("pointer_sets"))
    last = sets_of[0]
    before = got.select("u", "v", "w").join(last.select("u", "v"), ["u", "v"], "left_anti")
    return before.withColumn("pointer_sets", F.lit(None).cast("bigint")).unionByName(last)


def _finish(live: DataFrame, rounds: int, limit: int) -> DataFrame:
    def run(u, v, w, rank):
        r = kernels.dominant_rounds(u, v, rank)
        hit = r > 0
        return {"u": u[hit], "v": v[hit], "w": w[hit], "round": (r[hit] + rounds).astype("int32")}

    return _one_task(live, run, f"u bigint, v bigint, w {_weight_type(live)}, round int", limit)


def dominant_matching(
    edges: DataFrame, tie: str = "edge_hash", tail_edges: int = TAIL_EDGES, max_rounds: int = 100_000, recompute: str = "all",
    resume: str | None = None, log: list | None = None, argmax: str | None = None, finish=None, named: tuple[str, str] | None = None,
) -> DataFrame:
    """(u, v, w, round) of the unique locally-dominant matching under weight and ``tie``.

    ``tail_edges``: so many live edges or fewer are finished in one task with the same rounds (0:
    never). ``recompute='affected'`` keeps the pointers of vertices whose candidate is still
    live. ``resume`` names a folder in which rounds are kept and continued after a restart.
    ``log`` receives a dictionary per round. ``finish`` replaces the single-task finisher. Raises if
    ``max_rounds`` is reached. ``named`` are the columns with the original ids of relabelled edges, of which
    the tie is made: the pairs are then those of the original graph. Only ``id`` has no equal ties, which would fall to u and v.
    """
    if named and tie != "id":
        raise ValueError("original ids beside relabelled edges: only for the tie 'id'")
    spark = edges.sparkSession
    progress = Progress(spark, resume) if resume else None
    state = progress.load() if progress else None
    parts: list[DataFrame] = []
    kept: list[DataFrame] = []
    if state:
        rounds, kind, rows = state["round"], state["kind"], state["rows"]
        live = spark.read.parquet(progress.table("live", rounds))
        parts = [spark.read.parquet(progress.table("matching", r)) for r in range(1, rounds + 1) if r in state["rounds"]]
    else:
        live, seen = checkpoint_counted(to_arcs(edges, tie, named), top=F.max("w"), high=F.max("t" if tie == "id" else "src"))
        whole = _weight_type(edges) in ("bigint", "int", "smallint", "tinyint")
        kind = argmax or planner.choose_priority(seen["top"], seen["high"], tie, whole).name
        rounds, rows = 0, seen["rows"]
    old_ptr = None
    while rows:
        if planner.choose_finish(rows // 2, tail_edges).name == "tail":
            back = live.select(F.col("dst").alias("u"), F.col("src").alias("v"), F.col("t").alias("t1"))
            both = live.filter("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"), "w", F.col("t").alias("t2")).join(back, ["u", "v"])
            done, seen = checkpoint_counted((finish or _finish)(both, rounds, tail_edges), last=F.max("round"))
            parts.append(done)
            if log is not None:
                log.extend({"round": r["round"], "matched": r["matched"], "live_before": None} for r in done.groupBy("round").agg(F.count(F.lit(1)).alias("matched")).orderBy("round").collect())
            break
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError(f"matching not finished after {max_rounds} rounds")
        if recompute == "affected" and old_ptr is not None:
            ptr = durable(_affected(live, old_ptr, kind))
        else:
            ptr = pointers(live, kind)
            if recompute == "affected":
                ptr = durable(ptr)
        found, seen = checkpoint_counted(mutual(ptr).withColumn("round", F.lit(rounds)))
        if not seen["rows"]:
            if kind == "struct":
                raise RuntimeError("no edge is dominant: the order is not total")
            rounds, kind = rounds - 1, "struct"
            release(found)
            continue
        if progress:
            found = progress.write(found, "matching", rounds)
        how = planner.choose_prune(2 * seen["rows"]).name
        rest, left = checkpoint_counted(prune(live, found, how))
        if progress:
            rest = progress.write(rest, "live", rounds)
            progress.save({"round": rounds, "kind": kind, "rows": left["rows"], "rounds": list(range(1, rounds + 1))})
        if log is not None:
            log.append({"round": rounds, "matched": seen["rows"], "live_before": rows // 2})
        parts.append(found)
        kept.append(found)
        release(live)
        release(old_ptr)
        old_ptr = ptr if recompute == "affected" else None
        live, rows = rest, left["rows"]
        if len(kept) >= 32:  # keep the final union short
            merged = durable(_union(parts))
            for k in kept:
                release(k)
            parts, kept = [merged], [merged]
    return _union(parts) if parts else edges.select("u", "v", "w", F.lit(0).cast("int").alias("round")).limit(0)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0].select("u", "v", "w", F.col("round").cast("int").alias("round"))
    for p in parts[1:]:
        out = out.unionByName(p.select("u", "v", "w", F.col("round").cast("int").alias("round")))
    return out


def _affected(live: DataFrame, old: DataFrame, kind: str) -> DataFrame:
    """Pointers after pruning: a vertex whose candidate is still live keeps it, the others choose again."""
    alive = live.select("src").distinct()
    targets = alive.withColumnRenamed("src", "mate")
    keep = old.join(alive, "src", "left_semi").join(targets, "mate", "left_semi").select("src", "mate", "w")
    again = live.join(keep.select("src"), "src", "left_anti")
    return keep.unionByName(pointers(again, kind))


def dominant_matching_by(edges: DataFrame, keys: list[str], tie: str = "edge_hash", max_rounds: int = 100_000) -> DataFrame:
    """(keys, u, v, w, round): an independent matching in every group of ``keys``, all groups in the same rounds."""
    from sparkmatch.functions.ties import tie_value

    key = tuple(keys)
    both = edges.select(*key, F.explode(F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst"), "w"), F.struct(F.col("v").alias("src"), F.col("u").alias("dst"), "w"))).alias("a"))
    live, seen = checkpoint_counted(both.select(*key, "a.*").withColumn("t", tie_value(F.col("src"), F.col("dst"), tie)), top=F.max("w"), high=F.max("src"))
    whole = _weight_type(edges) in ("bigint", "int")
    kind = planner.choose_priority(seen["top"], seen["high"], tie, whole).name
    parts, rounds, rows = [], 0, seen["rows"]
    while rows:
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError(f"matching not finished after {max_rounds} rounds")
        found, got = checkpoint_counted(mutual(pointers(live, kind, key), key).withColumn("round", F.lit(rounds)))
        if not got["rows"]:
            if kind == "struct":
                raise RuntimeError("no edge is dominant: the order is not total")
            rounds, kind = rounds - 1, "struct"
            continue
        rest, left = checkpoint_counted(prune(live, found, planner.choose_prune(2 * got["rows"]).name, key))
        release(live)
        parts.append(found)
        live, rows = rest, left["rows"]
    out = parts[0] if parts else edges.select(*key, "u", "v", "w", F.lit(0).alias("round")).limit(0)
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.select(*key, "u", "v", "w", "round")
