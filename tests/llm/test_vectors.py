import numpy as np

from sparkmatch.llm import vector_graph as V

SCHEMA = "vec_id long, embedding array<float>, label int"


def exact(rows, threshold=0.9):
    ids = [i for i, _ in rows]
    ok = [v is not None and len(v) > 0 and all(x is not None and np.isfinite(x) for x in v) and any(v) for _, v in rows]
    link = np.zeros((len(rows), len(rows)), bool)
    for k in {len(v) for (_, v), o in zip(rows, ok) if o}:
        at = [i for i, (_, v) in enumerate(rows) if ok[i] and len(v) == k]
        m = np.array([rows[i][1] for i in at], np.float32).astype(np.float64)
        m /= np.linalg.norm(m, axis=1, keepdims=True)
        link[np.ix_(at, at)] = m @ m.T >= threshold
    np.fill_diagonal(link, False)
    comp = list(range(len(rows)))
    while True:
        new = [min([comp[i], *(comp[j] for j in np.flatnonzero(link[i]))]) for i in range(len(rows))]
        new = [new[c] for c in new]
        if new == comp:
            break
        comp = new
    low = {}
    for i, c in enumerate(comp):
        low.setdefault(c, []).append(ids[i])
    best = {c: min(x for x in v if x is not None) if any(x is not None for x in v) else None for c, v in low.items()}
    return sorted(((ids[i], int(link[i].sum()), best[comp[i]]) for i in range(len(rows))), key=repr)


def clumps(n_groups, size, singles, dim=32, seed=0, noise=0.03):
    rng = np.random.default_rng(seed)
    out = []
    for _ in range(n_groups):
        c = rng.normal(size=dim)
        c /= np.linalg.norm(c)
        out += [c + rng.normal(size=dim) * noise * rng.random() for _ in range(size)]
    out += list(rng.normal(size=(singles, dim)))
    return [x.tolist() for x in out]


def run(spark, rows, **kw):
    df = spark.createDataFrame([(i, v, 0) for i, v in rows], SCHEMA).selectExpr("*", "1 as uid", "2 as v")
    return sorted(((r["vec_id"], r["n_links"], r["component_id"]) for r in V.near_vectors(df, **kw).collect()), key=repr)


def test_groups_and_hot_cluster(spark):
    vectors = clumps(12, 9, 300) + clumps(1, 700, 0, seed=4)
    rows = list(enumerate(vectors))
    assert run(spark, rows) == exact(rows)


def test_copies_collapse(spark):
    some = clumps(3, 5, 60, seed=9)
    rows = list(enumerate(some + some[:1] * 900 + some[40:42] * 3 + [[-0.0, *some[50][1:]], [0.0, *some[50][1:]]]))
    assert run(spark, rows) == exact(rows)


def test_odd_vectors(spark):
    a, nan, inf = [1.0, 0.0, 0.0], float("nan"), float("inf")
    rows = [(0, a), (1, a), (2, None), (3, []), (4, [0.0] * 3), (5, [nan, 1.0, 0.0]), (6, [None, 1.0, 0.0]), (7, [inf, 0.0, 0.0]), (8, [1.0, 0.0]), (9, [2.0, 0.0]), (None, [0.0, 1.0, 0.0]), (1, a), (12, [1e-30, 0.0, 0.0])]
    assert run(spark, rows) == exact(rows)
    assert run(spark, []) == []


def test_query_recall_against_brute_force(spark):
    from sparkmatch.llm.queries import op10_vector_near_dedup

    sf = "/root/testdata/sf0.1"
    rows = [(r["vec_id"], r["embedding"]) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    got = op10_vector_near_dedup(spark, sf).collect()
    assert sorted(((r["vec_id"], r["n_links"], r["component_id"]) for r in got), key=repr) == exact(rows)
    assert all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got)


def unit(vectors):
    x = np.array(vectors)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def test_search_reaches_what_is_in_range():
    x = unit(clumps(6, 60, 200, seed=8))
    near = np.triu(x @ x.T >= 0.9, 1)
    a, b = V.range_links(x.astype(np.float32), V.build(x.astype(np.float32)), 0.9)
    assert near[a, b].sum() >= 0.99 * near.sum()
    lone = np.ones((1, 4), np.float32) / 2
    assert not len(V.range_links(lone, V.build(lone), 0.9)[0])


def test_search_computes_few_similarities(monkeypatch):
    """A search visits a part of the graph that does not grow with it."""
    seen = []
    real = np.einsum
    x = unit(clumps(0, 0, 6000, dim=24, seed=3)).astype(np.float32)
    lists = V.build(x)
    monkeypatch.setattr(V.np, "einsum", lambda *a: seen.append(len(a[1])) or real(*a))
    V.greedy(x, lists, x[:256], np.full((256, 1), V.medoid(x)), 2.0)
    assert sum(seen) / 256 < 1500


def test_lists_are_pruned():
    x = unit(clumps(4, 30, 100, seed=2)).astype(np.float32)
    rows, cand = np.arange(20), np.tile(np.arange(len(x)), (20, 1))
    out = V.robust_prune(x, rows, cand, x[:20] @ x.T)
    for r, picks in zip(rows, out):
        picks = picks[picks >= 0].tolist()
        d = lambda a, b: float(np.sqrt(max(0, 2 - 2 * float(x[a] @ x[b]))))
        assert r not in picks and len(set(picks)) == len(picks) and picks == sorted(picks, key=lambda v: d(r, v))
        assert all(V.ALPHA * d(a, b) > d(r, b) - 1e-3 for i, b in enumerate(picks) for a in picks[:i])


def test_two_levels_of_centres():
    x = unit(clumps(40, 30, 0, dim=16, seed=6, noise=0.2))
    c = V.Centres(x, 60, flat=10)
    assert c.top is not None and 40 <= c.base[-1] <= 90
    near = c.nearest(x, 3)
    every = np.concatenate(c.groups)
    best = (x @ every.T).argmax(axis=1)
    assert near.shape == (len(x), 3) and (np.diff(near, axis=1) > 0).all() and np.mean((near == best[:, None]).any(axis=1)) > 0.95
    assert np.array_equal(V.Centres(x, 2).nearest(x, 3), np.tile([0, 1], (len(x), 1)))


def test_rare_pairs_among_many(spark):
    rng = np.random.default_rng(12)
    x = rng.normal(size=(20_000, 24))
    x[:300] = x[300:600] + rng.normal(size=(300, 24)) * 0.15
    rows = [(i, v) for i, v in enumerate(x.tolist())]
    df, report = spark.createDataFrame([(i, v, 0) for i, v in rows], SCHEMA), {}
    got = {r["vec_id"]: r["n_links"] for r in V.near_vectors(df, report=report).collect()}
    u = unit(x.astype(np.float32).astype(np.float64))
    want = {i: 0 for i in range(len(u))}
    for a in range(0, len(u), 2000):
        for i, n in enumerate((u[a : a + 2000] @ u.T >= 0.9).sum(axis=1) - 1):
            want[a + i] = int(n)
    assert sum(want.values()) > 300 and all(got[i] <= want[i] for i in want)
    assert sum(got.values()) >= 0.98 * sum(want.values())
    assert report["there"] >= 50 and report["found"] >= V.RECALL * report["there"]


def test_low_recall_raises(spark, monkeypatch):
    import pytest

    monkeypatch.setattr(V, "_search", lambda shards, threshold: shards.selectExpr("uid", "0L as n", "0L as k", "uid as root").distinct())
    df = spark.createDataFrame([(i, v, 0) for i, v in enumerate(clumps(4, 4, 20))], SCHEMA)
    with pytest.raises(RuntimeError, match="audited links"):
        V.near_vectors(df)


def test_sql_against_brute_force():
    import duckdb
    import pyarrow as pa

    a, nan, inf = [1.0, 0.0, 0.0], float("nan"), float("inf")
    odd = [a, a, None, [], [0.0] * 3, [nan, 1.0, 0.0], [None, 1.0, 0.0], [inf, 0.0, 0.0], [1.0, 0.0], [2.0, 0.0]]
    rows = list(enumerate(odd + clumps(5, 6, 40)))
    con = duckdb.connect()
    con.register("embeddings", pa.table({"vec_id": pa.array([i for i, _ in rows], pa.int64()), "embedding": pa.array([v for _, v in rows], pa.list_(pa.float32()))}))
    got = con.execute(V.ORACLE_SQL).fetchall()
    assert sorted((r[:3] for r in got), key=repr) == exact(rows)
    assert all(r[3] == (r[0] == r[2]) for r in got)
