import random

import numpy as np
import xxhash

from sparkmatch.llm import golay_simhash as G
from sparkmatch.llm.queries import op1_simhash_near_dedup
from tests.llm.helpers import make_docs


def slow_fingerprint(text):
    words = (text or "").encode()
    words = bytes(c + 32 if 65 <= c <= 90 else c for c in words).replace(b"\t", b" ")
    for c in b"\n\x0b\x0c\r":
        words = words.replace(bytes([c]), b" ")
    words = [w for w in words.split(b" ") if w]
    if not words:
        return 0
    k = min(4, len(words))
    hs = [xxhash.xxh64_intdigest(b" ".join(words[i : i + k]), 42) for i in range(len(words) - k + 1)]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def brute_components(fps):
    parent = list(range(len(fps)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 4:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return [root(i) for i in range(len(fps))]


def test_query_against_brute_force(spark, sf):
    got = {r["doc_id"]: r for r in op1_simhash_near_dedup(spark, sf).collect()}
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    ids = sorted(texts)
    fps = [slow_fingerprint(texts[i]) for i in ids]
    labels = brute_components(fps)
    assert len(got) == len(ids)
    for i, fp, label in zip(ids, fps, labels):
        assert got[i]["fingerprint"] == f"{fp:016x}" and got[i]["component_id"] == ids[label]


def test_golay_keys_meet_within_four_bits():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 2**64, 400, dtype=np.uint64)
    b = a.copy()
    for i in range(len(b)):
        for bit in rng.choice(64, i % 5, replace=False):
            b[i] ^= np.uint64(1) << np.uint64(bit)
    ra, ka = G.keys_of(a)
    rb, kb = G.keys_of(b)
    have = set(zip(rb.tolist(), kb.tolist()))
    assert {r for r, k in zip(ra.tolist(), ka.tolist()) if (r, k) in have} == set(range(400))


def test_error_patterns_are_complete():
    e = G.error_patterns()
    n = (e >= 0).sum(axis=1)
    assert sorted(set(n.tolist())) == [1, 6] and (n == 6).sum() == 1771


def ball(spark, n, seed):
    rng = random.Random(seed)
    core = rng.getrandbits(64)
    out = {core}
    while len(out) < n:
        f = core
        for b in rng.sample(range(64), rng.randint(0, 4)):
            f ^= 1 << b
        out.add(f)
    return sorted(x - (1 << 64) if x >> 63 else x for x in out)


def test_dense_runs_give_the_same_components(spark):
    fps = ball(spark, 60, 3) + ball(spark, 50, 4) + [0, 1, 3, -1]
    df = spark.createDataFrame([(f,) for f in set(fps)], "fp bigint")

    def labels(run):
        raw = G.link_forest(df, run)
        links = raw.filter("v is not null")
        dense = raw.filter("v is null").selectExpr("u as fp").distinct()
        if run < 100:
            assert dense.count() > 0
        links = links.union(G.dense_links(dense))
        return {r["vid"]: r["label"] for r in G.components(links).collect()}

    small, large = labels(8), labels(4096)
    assert small == large
    order = sorted(set(fps))
    want = brute_components([f & (2**64 - 1) for f in order])
    for i, f in enumerate(order):
        assert large.get(f, f) == order[want[i]]


def test_odd_rows(spark):
    docs = make_docs(spark, [None, "", " \t ", "a", "A", "a b c d e", "ſ K"]).union(make_docs(spark, {3: "a"}))
    docs = docs.withColumn("fp", docs["text"]).withColumn("label", docs["text"])
    got = [(r["doc_id"], r["fp"], r["component_id"]) for r in G.near_groups(docs).collect()]
    by = dict((i, c) for i, _, c in got)
    assert len(got) == 8 and by[0] == by[1] == by[2] == 0 and by[3] == by[4] == 3
    assert G.near_groups(docs.limit(0)).count() == 0
