import random

import numpy as np
import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st

from sparkmatch.operators import canonical as C
from sparkmatch.operators import dominant as D
from sparkmatch.operators import kernels as K
from sparkmatch.operators import measures as M

HAND = {
    "one edge": ([(0, 1, 5)], {(0, 1)}, 1),
    "rising path": ([(0, 1, 1), (1, 2, 2), (2, 3, 3)], {(2, 3), (0, 1)}, 2),
    "tight half": ([(0, 1, 10), (1, 2, 11), (2, 3, 10)], {(1, 2)}, 1),
    "equal path": ([(i, i + 1, 1) for i in range(5)], {(4, 5), (2, 3), (0, 1)}, 3),
    "tied cycle": ([(0, 1, 1), (1, 2, 1), (2, 3, 1), (0, 3, 1)], {(2, 3), (0, 1)}, None),
    "star": ([(0, i, i) for i in range(1, 10)], {(0, 9)}, 1),
    "two triangles": ([(0, 1, 3), (1, 2, 2), (0, 2, 1), (3, 4, 1), (4, 5, 2), (3, 5, 3)], {(0, 1), (3, 5)}, 1),
}


def frame(spark, rows):
    return spark.createDataFrame(rows, "u long, v long, w long")


def pairs(df):
    return {(r["u"], r["v"]) for r in df.collect()}


def slow_greedy(rows, tie):
    h = lambda x: x * 2654435761 % 4294967296
    eh = lambda u, v: (h(u) + v * 40503) % 2147483647 * 2654435761 % 4294967296
    key = {"id": lambda u, v: (v, u), "vertex_hash_portable": lambda u, v: (max(h(u), h(v)), min(h(u), h(v))), "edge_hash_portable": lambda u, v: (eh(u, v), u, v)}[tie]
    used, out = set(), set()
    for u, v, w in sorted(rows, key=lambda r: (r[2], *key(r[0], r[1])), reverse=True):
        if u not in used and v not in used:
            used |= {u, v}
            out.add((u, v))
    return out


@pytest.mark.parametrize("name", HAND)
def test_hand_graphs(spark, name):
    rows, want, rounds = HAND[name]
    e = frame(spark, rows)
    for tail in (0, 100):
        got = D.dominant_matching(e, "id", tail_edges=tail)
        assert pairs(got) == want
        assert rounds is None or max(r["round"] for r in got.collect()) == rounds
    assert pairs(D.greedy_matching(e)) == want == pairs(D.serial_dominant(e))
    assert set(M.check_matching(e, got).first()) == {0}


def test_dirty_and_empty(spark):
    dirty = spark.createDataFrame([(1, 1, 9), (2, 1, 3), (1, 2, 5), (3, 4, 0), (5, 6, None)], "u long, v long, w long")
    assert [tuple(r) for r in C.canonical_edges(dirty, drop_null=True).collect()] == [(1, 2, 5)]
    with pytest.raises(Exception, match="no weight"):
        C.canonical_edges(dirty).collect()
    assert [tuple(r) for r in C.canonical_edges(dirty, "sum", True).collect()] == [(1, 2, 8)]
    nan = spark.createDataFrame([(1, 2, float("nan")), (2, 3, -0.0), (3, 4, 1.5)], "u long, v long, w double")
    assert [tuple(r) for r in C.canonical_edges(nan, drop_null=True).collect()] == [(3, 4, 1.5)]
    none = frame(spark, [])
    assert D.dominant_matching(none).count() == 0 and D.greedy_matching(none).count() == 0
    real = spark.createDataFrame([(0, 1, 1.5), (1, 2, 2.5), (2, 3, 1.5)], "u long, v long, w double")
    assert pairs(D.dominant_matching(real, "id", tail_edges=0)) == {(1, 2)}


@pytest.mark.parametrize("tie", ["id", "vertex_hash_portable", "edge_hash_portable"])
def test_all_methods_agree(spark, tie):
    rng = random.Random(hash(tie) % 1000)
    rows = {(min(a, b), max(a, b)): rng.choice([1, 2, 3, 50_000_000_000]) for a, b in ((rng.randrange(120), rng.randrange(120)) for _ in range(900)) if a != b}
    rows = [(u, v, w) for (u, v), w in rows.items()]
    want, e = slow_greedy(rows, tie), frame(spark, rows)
    log = []
    for options in ({"tail_edges": 0, "log": log}, {"tail_edges": 0, "recompute": "affected"}, {"tail_edges": 0, "argmax": "struct"}, {"tail_edges": 10**6}, {"tail_edges": 100}):
        got = D.dominant_matching(e, tie, **options)
        assert pairs(got) == want
    assert pairs(D.greedy_matching(e, tie)) == want == pairs(D.serial_dominant(e, tie))
    assert set(M.check_matching(e, got, tie).first()) == {0}
    assert sum(r["matched"] for r in log) == len(want) and log[0]["live_before"] == len(rows)
    one = D.dominant_matching(e, tie, tail_edges=0).collect()
    two = D.dominant_matching(e, tie, tail_edges=10**6).collect()
    assert sorted(map(tuple, one)) == sorted(map(tuple, two))


@settings(max_examples=60, deadline=None, suppress_health_check=list(HealthCheck))
@given(st.lists(st.tuples(st.integers(0, 8), st.integers(0, 8), st.integers(1, 6)), max_size=20))
def test_half_of_the_optimum(edges):
    import numpy as np

    best = {}
    for a, b, w in edges:
        if a != b:
            best[min(a, b), max(a, b)] = max(w, best.get((min(a, b), max(a, b)), 0))
    if not best:
        return
    u, v, w = (np.array(x) for x in zip(*((a, b, c) for (a, b), c in best.items())))
    rank = K.ranks(u, v, w, np.stack([u, v], 1))
    taken = K.greedy(u, v, rank)
    assert ((K.dominant_rounds(u, v, rank) > 0) == taken).all() and (K.pointer_worklist(u, v, rank)[0] == taken).all()
    opt = K.exact_weight(u.tolist(), v.tolist(), w.tolist())
    assert 2 * w[taken].sum() >= opt >= w[taken].sum()


def test_metamorphic(spark):
    rows = [(0, 1, 10), (1, 2, 11), (2, 3, 10), (3, 4, 4)]
    base = pairs(D.dominant_matching(frame(spark, rows), "id"))
    assert pairs(D.dominant_matching(frame(spark, [(u, v, 7 * w) for u, v, w in rows]), "id")) == base
    assert pairs(D.dominant_matching(frame(spark, [*rows, (0, 4, 1)]), "id")) - {(0, 4)} == base


def test_equal_weights_need_hashing(spark):
    from sparkmatch.sources.generators import path

    p = path(spark, 1500)
    by_id, by_hash = (D.dominant_matching(p, t).agg({"round": "max"}).first()[0] for t in ("id", "vertex_hash_portable"))
    assert by_id == 750 and by_hash < 20


def test_groups_match_alone(spark):
    rows = [(g, u, v, w) for g in ("a", "b") for u, v, w in HAND["two triangles"][0]]
    e = spark.createDataFrame(rows, "g string, u long, v long, w long")
    got = D.dominant_matching_by(e, ["g"], "id").collect()
    assert {(r["g"], r["u"], r["v"]) for r in got} == {(g, u, v) for g in "ab" for u, v in HAND["two triangles"][1]}


def test_resume(spark, tmp_path):
    rng = random.Random(1)
    rows = [(u, v, w) for (u, v), w in {(min(a, b), max(a, b)): rng.randint(1, 5) for a, b in ((rng.randrange(60), rng.randrange(60)) for _ in range(400)) if a != b}.items()]
    e, where = frame(spark, rows), f"file://{tmp_path}/run"
    with pytest.raises(RuntimeError):
        D.dominant_matching(e, "id", tail_edges=0, resume=where, max_rounds=2)
    got = D.dominant_matching(e, "id", tail_edges=0, resume=where)
    assert pairs(got) == slow_greedy(rows, "id") and max(r["round"] for r in got.collect()) > 2


def test_plans(spark):
    a = C.arcs(frame(spark, HAND["star"][0]))
    for kind in ("long_id", "decimal_id"):
        plan = D.pointers(a, kind)._jdf.queryExecution().toString()
        assert "HashAggregate" in plan and "SortAggregate" not in plan and "Python" not in plan
    plan = D.mutual(D.pointers(a, "long_id"))._jdf.queryExecution().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan and "Python" not in plan


def test_fixture_numbers(spark):
    from sparkmatch.sources.workloads import WORKLOADS

    sf = "/root/testdata/sf0.01"
    for name, m, card, weight in (("trade", 48518, 100, 2712216758), ("supply", 51731, 100, 11183), ("handoff", 6518, 74, 2336925), ("cosupply", 4950, 50, 19207624201), ("coactive", 4444, 74, 2989339)):
        e = WORKLOADS[name](spark, sf).cache()
        assert e.count() == m and tuple(M.matching_stats(D.dominant_matching(e, "id")).first()) == (card, weight)
    small = WORKLOADS["cosupply"](spark, "/root/testdata/sf0.001")
    opt = M.exact_matching(small).first()["opt"]
    assert opt == 13994873129 and M.upper_bound(small).first()["ub"] == 14295125804


def test_exact_optimum_against_enumeration(spark):
    """All sets of disjoint edges of six vertices, by triples; the query itself covers all nations."""
    import itertools

    rng = np.random.default_rng(4)
    for _ in range(5):
        edges = [(a, b, int(rng.integers(1, 100))) for a, b in itertools.combinations(range(6), 2) if rng.random() < 0.8]
        want = max(sum(e[2] for e in es) for k in (1, 2, 3) for es in itertools.combinations(edges, k) if len({x for e in es for x in e[:2]}) == 2 * k)
        assert M.exact_matching(frame(spark, edges)).first()["opt"] == want
    u, v = np.array(list(itertools.combinations(range(18), 2))).T
    w = rng.integers(1, 1000, len(u))
    with_all = K.exact_weight(u.tolist(), v.tolist(), w.tolist())
    assert with_all == K._exact_by_halves(list(range(18)), u.tolist(), v.tolist(), w.tolist()) >= int(w.max())
