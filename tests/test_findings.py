"""Cases of the second review: each failed before its change."""

import numpy as np
import pytest

from sparkmatch import experiments
from sparkmatch.operators import canonical as C
from sparkmatch.operators import cooccurrence, wordgrams
from sparkmatch.operators import dominant as D
from sparkmatch.operators import measures as M
from sparkmatch.operators import partitioning as P
from sparkmatch.operators import protocol, reorder
from sparkmatch.operators.components import _stamp
from sparkmatch.queries import ORACLES, QUERIES
from sparkmatch.sources.workloads import WORKLOAD_SQL, WORKLOADS


def test_stamp_of_many_rows_does_not_overflow(spark):
    many = spark.range(1_500_000).selectExpr("id AS u", "id + 1 AS v")
    assert _stamp(many)[0] == 1_500_000


def test_serial_methods_over_more_edges_than_one_task_takes(spark):
    rng = np.random.default_rng(3)
    rows = {(int(u), int(v)) for u, v in rng.integers(0, 60, (400, 2)) if u < v}
    e = spark.createDataFrame([(u, v, int(w)) for (u, v), w in zip(sorted(rows), rng.integers(1, 20, len(rows)))], "u long, v long, w long")
    want = sorted(map(tuple, D.dominant_matching(e, "id").select("u", "v", "w").collect()))
    for limit in (0, 60, 10_000):
        assert sorted(map(tuple, D.greedy_matching(e, max_edges=limit).collect())) == want
        got = D.serial_dominant(e, max_edges=limit).collect()
        assert sorted(tuple(r)[:3] for r in got) == want
        assert limit == 0 or any(r["pointer_sets"] for r in got)


def test_inner_products_round_as_floats(spark, tmp_path):
    import duckdb

    half = float(np.float32(0.0125))  # 1000 times this is 12.4999997 as a double and 12.5 as a float
    rows = [(0, [half, 0.5]), (1, [half, 0.5]), (2, [None, 0.5]), (3, None)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").coalesce(1).write.parquet(f"{tmp_path}/embeddings.parquet")
    got = sorted(map(tuple, WORKLOADS["vector_ball"](spark, str(tmp_path)).collect()))
    c = duckdb.connect()
    c.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
    assert got == sorted(c.execute(WORKLOAD_SQL["vector_ball"]).fetchall()) and got[0] == (0, 1, 250169)


def test_an_owner_that_awaits_an_answer_does_not_leave(spark):
    """Vertex 0 has asked its only neighbour, which first waits for 2: the plain local rule loses their pair."""
    e = spark.createDataFrame([(0, 1, 1), (1, 2, 2), (2, 3, 3)], "u long, v long, w long")
    own = spark.createDataFrame([(i, i) for i in range(4)], "vid long, part int")
    arcs = C.with_parts(C.arcs(e), own).coalesce(1).localCheckpoint()
    pairs = {t: sorted((r["u"], r["v"]) for r in protocol.run_supersteps(arcs, 4, "p2p", termination=t).matching.collect()) for t in ("local", "local_drained")}
    assert pairs["local"] == [(2, 3)] and pairs["local_drained"] == [(0, 1), (2, 3)]


@pytest.mark.parametrize("name", ["best_version", "perf_profile", "edp_table"])
def test_measures_read_the_events(spark, sf, name):
    import duckdb

    got = QUERIES[name](spark, sf)
    assert any(f.endswith("events.parquet") for f in got.inputFiles())
    c = duckdb.connect()
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{sf}/events.parquet'")
    assert sorted(map(tuple, got.collect())) == sorted(c.execute(ORACLES[name]).fetchall())


@pytest.mark.parametrize("block,chunk,explicit", [(40, 7, 0), (40, 100_000, 50), (10_000, 30, 0)])
def test_edges_of_common_buckets_without_a_row_per_pair(spark, block, chunk, explicit):
    rng = np.random.default_rng(5)
    points = [(str(g), int(b), int(x), int(c)) for g, b, x, c in zip(rng.integers(0, 2, 300), rng.integers(0, 12, 300), rng.integers(0, 40, 300), rng.integers(-5, 9, 300))]
    want: dict = {}
    for g, b, x, c in points:
        for h, d, y, e in points:
            if (g, b) == (h, d) and x < y:
                want[g, x, y] = want.get((g, x, y), 0) + c + e
    want = {k: w for k, w in want.items() if w > 0}
    df = spark.createDataFrame([*points, (None, 1, 1, 1), ("0", None, 2, 2)], "g string, b long, x long, c long")
    edges = cooccurrence.edges(df, block, chunk)
    assert {(r["g"], r["u"], r["v"]): r["w"] for r in edges.collect()} == want and edges.count() == len(want)
    plain = D.dominant_matching_by(spark.createDataFrame([(*k, w) for k, w in want.items()], "g string, u long, v long, w long"), ["g"], "id")
    got = cooccurrence.matching(df, lambda e: D.dominant_matching_by(e, ["g"], "id"), explicit, block, chunk)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, plain.collect()))


def test_supersteps_left_in_one_task_send_the_same_messages(spark):
    rng = np.random.default_rng(7)
    rows = {(int(u), int(v)): int(w) for u, v, w in zip(rng.integers(0, 40, 300), rng.integers(0, 40, 300), rng.integers(1, 9, 300)) if u < v}
    e = spark.createDataFrame([(*k, w) for k, w in rows.items()], "u long, v long, w long")
    arcs = C.with_parts(C.arcs(e), spark.createDataFrame([(i, i % 3) for i in range(40)], "vid long, part int")).coalesce(1).localCheckpoint()
    keys = [f"spark.sql.execution.arrow.max{k}PerBatch" for k in ("Bytes", "Records")]
    before = [spark.conf.get(k) for k in keys]
    runs = [protocol.run_supersteps(arcs, 3, "p2p", termination="local_sum", tail_arcs=n) for n in (0, len(rows) // 2, 10_000)]
    got = [(r.steps, sorted(map(tuple, r.messages.collect())), sorted(map(tuple, r.matching.collect()))) for r in runs]
    assert got[0] == got[1] == got[2] and len(runs[0].steps) > 3
    assert before == [spark.conf.get(k) for k in keys]
    assert got[0][2] == sorted(map(tuple, D.dominant_matching(e, "id").select("u", "v", "w").collect()))


def test_an_owner_of_many_arcs_is_packed(spark):
    """A superstep takes a few dozen bytes an arc, and nothing closed is carried on."""
    import tracemalloc

    import pyarrow as pa

    hubs, near = 20, 20_000
    dst = np.tile(np.arange(near) + 1000, hubs)
    chunk = lambda lo: dst[lo:lo + protocol.CHUNK]
    arcs = [protocol._batch(protocol.ARCS, 1, 0, k, len(chunk(lo)), 0, 0, -1, chunk(lo).tobytes() + np.ones(len(chunk(lo)), np.int32).tobytes() + b"\3" * len(chunk(lo))) for k, lo in enumerate(range(0, len(dst), protocol.CHUNK))]
    verts = protocol._batch(protocol.VERTICES, 1, 0, 0, hubs, 0, 0, -1, np.arange(hubs).tobytes() + np.full(hubs, near, np.int32).tobytes())
    tracemalloc.start()
    out = list(protocol._superstep(0, "park", True, "global")([verts, *arcs]))
    assert tracemalloc.get_traced_memory()[1] < 60 * len(dst)
    tracemalloc.stop()
    state = [b for b in out if b.column(0)[0].as_py() in (protocol.VERTICES, protocol.ARCS)]
    assert sum(b.column(3)[0].as_py() for b in state if b.column(0)[0].as_py() == protocol.ARCS) == len(dst)
    asked = [pa.Table.from_batches([b]).to_pylist() for b in out if b.column(0)[0].as_py() == protocol.MESSAGE][0]
    assert len(asked) == hubs and {r["a"] for r in asked} == {1000}
    inbox = protocol._batch(protocol.MESSAGE, hubs, 0, np.full(hubs, protocol.REQUEST), np.arange(hubs), np.full(hubs, 1000), 1, 0)
    after = list(protocol._superstep(1, "park", True, "global")([*sorted(state, key=lambda b: b.column(0)[0].as_py()), inbox]))
    assert {b.column(0)[0].as_py() for b in after} == {protocol.MESSAGE, protocol.PAIR, protocol.COUNTS}
    assert sum(b.num_rows for b in after if b.column(0)[0].as_py() == protocol.MESSAGE) == len(dst) - hubs


@pytest.mark.parametrize("chunk,words", [(60, 40), (wordgrams.CHUNK_BYTES, wordgrams.RANGE_WORDS)])
def test_gram_edges_of_odd_texts(spark, chunk, words):
    rng = np.random.default_rng(3)
    vocabulary = ["a", "b", "ab", "a\n", "a\n\tb", "a\x00", "a\x01", "", "\u00e9", "\U0001f600", "\uffee", "a!", "A"]
    texts = [" ".join(vocabulary[i] for i in rng.integers(0, len(vocabulary), n)) for n in (*rng.integers(0, 30, 60), 400)]
    texts += [None, "", " ", "  ", "   ", "x y z", "x x x x x x x", "p q p q p q", "p q p", texts[0], "0 0 0"]
    grams = [[" ".join(w[i:i + 3]) for i in range(len(w) - 2)] for w in (t.split(" ") for t in texts if t is not None)]
    rank = {g: i for i, g in enumerate(sorted({x for g in grams for x in g}, key=lambda x: x.encode()))}
    want: dict = {}
    for g in grams:
        for x, y in zip(g, g[1:]):
            if x != y:
                e = tuple(sorted((rank[x], rank[y])))
                want[e] = want.get(e, 0) + 1
    got = wordgrams.gram_edges(spark.createDataFrame([(t,) for t in texts], "text string"), chunk, words).collect()
    assert {(r["u"], r["v"]): r["w"] for r in got} == want and len(got) == len(want)
    assert wordgrams.gram_edges(spark.createDataFrame([(None,), ("a b",)], "text string")).collect() == []


def test_edges_kmer_text_shuffles_blocks(spark):
    """At most 15 bytes for each word of the input, through all shuffles: names and strings took over 80."""
    written = lambda: spark.sparkContext._jsc.sc().statusStore().executorSummary("driver").totalShuffleWrite()
    before = written()
    assert len(QUERIES["edges_kmer_text"](spark, "/root/testdata/sf0.01").collect()) == 308694
    words = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").selectExpr("sum(size(split(text, ' ', -1)))").first()[0]
    assert written() - before < 15 * words


def test_modelled_problems_place_a_graph_once(spark, sf, monkeypatch):
    calls, dense = [], P.dense_index
    monkeypatch.setattr(P, "dense_index", lambda *a, **k: calls.append(1) or dense(*a, **k))
    keys = ["spark.sql.execution.arrow.maxBytesPerBatch", "spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.classic.shuffleDependency.fileCleanup.enabled"]
    before = [spark.conf.get(k) for k in keys]
    problems = (("handoff", 4), ("handoff", 16), ("turn_path", 4))
    got = experiments.modelled_transports(spark, sf, problems).collect()
    assert len(calls) == 2 and before == [spark.conf.get(k) for k in keys]
    want = []
    for graph, p in problems:
        e = WORKLOADS[graph](spark, sf).select("u", "v", "w").localCheckpoint()
        a = C.with_parts(C.arcs(e), experiments.owners_of(e, p, "natural")).localCheckpoint()
        model = M.transport_model(protocol.run_supersteps(a, p, "p2p").messages, P.process_degrees(P.process_graph(a), p))
        want += [(graph, p, r["variant"], pytest.approx(r["seconds"], rel=1e-12), r["supersteps"], r["widest"]) for r in model.collect()]
    assert list(map(tuple, got)) == want


def test_handoff_across_hours_with_ties(spark, tmp_path):
    import duckdb

    c = duckdb.connect()
    c.execute(f"""COPY (SELECT range AS event_id, TIMESTAMP '2024-01-01' + to_minutes(CAST((range * 7919 % 40) * 59 AS BIGINT)) AS ts,
        range * 31 % 17 AS user_id, 1.0 + range % 5 AS value FROM range(200)) TO '{tmp_path}/events.parquet'""")
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    got = QUERIES["edges_handoff"](spark, str(tmp_path)).collect()
    assert sorted(map(tuple, got)) == sorted(c.execute(ORACLES["edges_handoff"]).fetchall()) and len(got) > 30


@pytest.mark.parametrize("shift,weights", [(0, 4), (1 << 33, 4), (0, 1 << 40)])
def test_relabelled_edges_match_as_the_original_ones(spark, shift, weights):
    rng = np.random.default_rng(11)
    rows = sorted({(int(u) + shift, int(v) + shift) for u, v in rng.integers(0, 60, (400, 2)) if u < v})
    e = spark.createDataFrame([(*k, int(w) * weights // 4) for k, w in zip(rows, rng.integers(1, 5, len(rows)))], "u long, v long, w long")
    want = sorted(map(tuple, D.dominant_matching(e, "id").collect()))
    for pos in (reorder.rcm_order(e).localCheckpoint(), reorder.order_random(C.vertices(e)).localCheckpoint()):
        moved = reorder.apply_order(e, pos).localCheckpoint()
        for options in ({}, {"tail_edges": 0}, {"tail_edges": 0, "recompute": "affected", "argmax": "struct"}):
            got = D.dominant_matching(moved, "id", named=("u0", "v0"), **options)
            assert {x for r in got.collect() for x in (r["u"], r["v"])} <= set(range(60))
            assert sorted(map(tuple, reorder.restore_ids(got, pos).select("u", "v", "w", "round").collect())) == want
        other = D.dominant_matching(moved, "id").select("u", "v", "w", "round")
        assert weights > 4 or sorted(map(tuple, reorder.restore_ids(other, pos).collect())) != want  # positions in the tie key
    with pytest.raises(ValueError):
        D.dominant_matching(moved, "edge_hash", named=("u0", "v0"))


def test_match_relabelled_basket_meets_positions(spark, sf, monkeypatch):
    """The rounds work on the reordered graph, not on the ids that the order was made from."""
    import duckdb

    seen, plain = [], D.dominant_matching
    monkeypatch.setattr(D, "dominant_matching", lambda e, *a, **k: seen.append(e) or plain(e, *a, **k))
    got = sorted(map(tuple, QUERIES["match_relabelled_basket"](spark, sf).collect()))
    e = WORKLOADS["basket"](spark, sf).select("u", "v", "w").localCheckpoint()
    pos = {r["vid"]: r["pos"] for r in reorder.rcm_order(e).collect()}
    moved = sorted((*sorted((pos[r["u"]], pos[r["v"]])), r["w"]) for r in e.collect())
    assert sorted(map(tuple, seen[0].select("u", "v", "w").collect())) == moved != sorted(map(tuple, e.collect()))
    c = duckdb.connect()
    c.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{sf}/lineitem.parquet'")
    assert got == sorted(c.execute(ORACLES["match_relabelled_basket"]).fetchall())
