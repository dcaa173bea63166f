import math

import pytest
from pyspark.sql import functions as F

from sparkmatch import experiments as E
from sparkmatch.functions.sqlsurface import register
from sparkmatch.operators import canonical as C
from sparkmatch.operators import joins as J
from sparkmatch.operators import measures as M
from sparkmatch.operators import partitioning as P
from sparkmatch.operators import reorder
from sparkmatch.plans import planner
from sparkmatch.sources import edges as IO
from sparkmatch.sources import generators as G
from sparkmatch.sources.workloads import WORKLOADS
from sparkmatch.storage import durable


def test_rcm_numbers_and_both_forms(spark, sf):
    e = durable(WORKLOADS["trade"](spark, "/root/testdata/sf0.01").select("u", "v", "w"))
    pos = durable(reorder.rcm_order(e))
    assert reorder.bandwidth(e, reorder.order_natural(C.vertices(e))).first()["bandwidth"] == 1598
    assert reorder.bandwidth(e, pos).first()["bandwidth"] == 1079
    a = C.with_parts(C.arcs(e), P.owner_by_position(pos, 16))
    assert tuple(M.augmented_edge_stats(a, 16).first())[:2] == (96605, 46111)
    small = durable(WORKLOADS["handoff"](spark, sf).select("u", "v", "w"))
    two = small.union(small.selectExpr("u + 1000", "v + 1000", "w"))
    local = sorted(map(tuple, reorder.rcm_order(two).collect()))
    levels = sorted(map(tuple, reorder.rcm_order(two, max_local=0).collect()))
    assert local == levels and sorted(p for _, p in local) == list(range(len(local)))


def test_rcm_restores_a_band(spark):
    hidden = durable(G.banded(spark, 400, 3, fill=1.0, shuffle_ids=True))
    before = reorder.bandwidth(hidden, reorder.order_natural(C.vertices(hidden))).first()["bandwidth"]
    after = reorder.bandwidth(hidden, reorder.rcm_order(hidden)).first()["bandwidth"]
    assert after <= 8 < before
    assert reorder.raster(hidden, durable(reorder.order_random(C.vertices(hidden))), 8).agg(F.sum("nnz")).first()[0] == 2 * hidden.count()


def test_dense_index_and_owners(spark):
    ids = spark.range(1000).select((F.col("id") * 7).alias("vid"))
    rows = {r["vid"]: r["idx"] for r in P.dense_index(ids, "vid").collect()}
    assert rows == {7 * i: i for i in range(1000)}
    parts = P.owner_block(ids, 16).groupBy("part").count().collect()
    assert {r["part"] for r in parts} == set(range(16)) and max(r["count"] for r in parts) - min(r["count"] for r in parts) <= 1
    bal = P.owner_balanced(ids.withColumn("deg", F.lit(2)), 4).groupBy("part").count().collect()
    assert {r["count"] for r in bal} == {250}


def test_generators(spark):
    def rows(df):
        return sorted(map(tuple, df.collect()))

    for make in (lambda: G.rmat(spark, 8, seed=42), lambda: G.rgg(spark, 512), lambda: G.sbm(spark, 400, 20), lambda: G.banded(spark, 300, 8)):
        one = rows(make())
        assert one == rows(make()) and len({r[:2] for r in one}) == len(one) and all(u < v and w > 0 for u, v, w in one)
    assert G.rmat(spark, 8, raw=True).count() == 16 << 8
    assert G.grid(spark, 64, 64).count() == 2 * 64 * 63
    n = 4096
    d = G.rgg_radius(n)
    deg = 2 * G.rgg(spark, n, d).count() / n
    assert 0.8 * n * math.pi * d * d < deg < 1.05 * n * math.pi * d * d
    e = durable(G.rgg(spark, n, d))
    pg = P.process_graph(C.with_parts(C.arcs(e), durable(P.owner_block(C.vertices(e), 8))))
    assert M.process_stats(pg, 8).first()["d_max"] <= 2  # strips have two neighbours
    big = [G.rgg_radius(2**k) for k in (29, 30)]
    assert abs(big[0] - 8.57e-5) < 1e-7 and abs(big[1] - 6.12e-5) < 1e-7


def test_printed_arithmetic(spark):
    assert 512 * 511 // 2 == 130816
    for graph, variant, _, kj, kw, _, _, printed in E.PRINTED:
        if graph != "friendster":
            assert abs(M.edp_from_power(kj, kw) / printed - 1) < 0.01, (graph, variant)
    best = {r["graph"]: (r["variant"], round(r["speedup"], 2)) for r in M.best_versions(E.printed_bench(spark)).collect()}
    assert best["cage15"] == ("nbr_coll", 6.0) and best["friendster"] == ("one_sided", 4.45)
    profile = M.performance_profile(E.printed_bench(spark)).collect()
    assert max(r["ratio"] for r in profile) == 6.0 and all(r["share"] == 1 for r in profile if r["variant"] == "p2p" and r["ratio"] == 6.0)


def test_files(spark, tmp_path):
    e = G.grid(spark, 3, 3)
    e.write.parquet(f"{tmp_path}/e")
    assert IO.read_edges(spark, f"{tmp_path}/e").count() == 12
    e.write.option("header", True).csv(f"{tmp_path}/c")
    assert IO.read_edges(spark, f"{tmp_path}/c", "csv").count() == 12
    (tmp_path / "m.mtx").write_text("%%MatrixMarket matrix coordinate real symmetric\n% note\n3 3 3\n2 1 1.5\n3 2 -2\n3 3 9\n")
    assert sorted(map(tuple, IO.read_mtx(spark, f"{tmp_path}/m.mtx").collect())) == [(0, 1, 2), (1, 2, 2)]
    (tmp_path / "equal.mtx").write_text("%%MatrixMarket matrix coordinate real general\n\n5 2 3\n5 2 3\n1 4 7\n2 1 1\n")  # an entry equal to the size line
    assert sorted(map(tuple, IO.read_mtx(spark, f"{tmp_path}/equal.mtx").collect())) == [(0, 1, 1), (0, 3, 7), (1, 4, 3)]
    (tmp_path / "t.tsv").write_text("1\t2\t3\n2\t1\t5\n")
    assert [tuple(r) for r in IO.read_tsv_edges(spark, f"{tmp_path}/t.tsv").collect()] == [(1, 2, 5)]
    IO.write_matching(e.withColumn("round", F.lit(1)), f"{tmp_path}/out")
    assert spark.read.parquet(f"{tmp_path}/out").count() == 12
    IO.write_report(e, f"{tmp_path}/r")
    assert spark.read.json(f"{tmp_path}/r").count() == 12


def test_joins(spark):
    a = spark.createDataFrame([(1, 5), (2, 17), (3, 40)], "i long, x long")
    b = spark.createDataFrame([(1, 7), (2, 20), (3, 100)], "j long, y long")
    assert sorted((r["i"], r["j"]) for r in J.band_join(a, b, "x", "y", 3).collect()) == [(1, 1), (2, 2)]
    left = spark.createDataFrame([("k", 10), ("k", 3), ("z", 9)], "k string, t long")
    right = spark.createDataFrame([("k", 1, "a"), ("k", 9, "b"), ("k", 10, "c")], "k string, t long, v string")
    assert sorted((r["k"], r["t"], r["got"]) for r in J.asof(left, right, "k", "t", "v", "got").collect()) == [("k", 3, "a"), ("k", 10, "b"), ("z", 9, None)]


def test_sql_surface(spark):
    e = G.grid(spark, 2, 2)
    register(spark, {"grid": e})
    assert spark.sql("SELECT owner_block(5, 10, 4), edge_key(1, 2) = edge_key(2, 1)").first()[:] == (2, True)
    assert spark.sql("SELECT matching_weight(w) FROM edges_grid").first()[0] == 4
    assert spark.sql("SELECT count(*) FROM rmat_edges(4, 2, 7)").first()[0] == 32
    assert spark.sql("SELECT t.* FROM edges_grid e, LATERAL neighbors(e.u, e.v, e.w) t").count() == 8


def test_planner():
    assert planner.choose_priority(10, 10, "id").name == "long_id"
    assert planner.choose_priority(1 << 40, 10, "id").name == "decimal_id"
    assert planner.choose_priority(10, 10, "vertex_hash_portable").name == "long_hash"
    assert planner.choose_priority(1, 1, "id", whole=False).name == "struct"
    assert planner.choose_prune(10).name == "broadcast" and planner.choose_prune(10**9).name == "shuffle"
    assert planner.choose_finish(5, 10).name == "tail" and "fit" in planner.explain(planner.choose_finish(5, 10))


def test_predicates(spark):
    e = G.grid(spark, 4, 4)
    a = C.arcs(e)
    hubs, rest = C.split_hubs(a, 3)
    assert hubs.count() == 4 * 4 and hubs.count() + rest.count() == a.count()
    assert C.induced(e, spark.range(8).withColumnRenamed("id", "vid")).count() == 10
    assert 0 < C.sample_edges(e, 2).count() < e.count() and C.threshold(e, 2).count() == 0
    assert [(r["start"], r["len"]) for r in C.csr_offsets(a).orderBy("src").collect()][:3] == [(0, 2), (2, 3), (5, 3)]
    assert len(C.adjacency(a).filter("src = 5").first()["nbrs"]) == 4


@pytest.mark.parametrize("name", ["process_graphs", "traffic"])
def test_experiments_run(spark, sf, name):
    rows = getattr(E, name)(spark, sf, graphs=("handoff",))
    assert rows and all(r["graph"] == "handoff" for r in rows)


def test_measured_run(spark, sf):
    rows = [E.measure(spark, sf, "handoff", 4, v) for v in ("p2p", "nbr_coll", "ext_p2p")]
    assert len({r["weight"] for r in rows}) == 1 and all(r["edp"] > 0 and 0 <= r["exchange_pct"] <= 100 for r in rows)
    best, profile = E.best_and_profile(spark, rows)
    assert best.count() == 1 and profile.count() >= 2
