import zlib

import numpy as np
from pyspark.sql import functions as F

from sparkmatch.llm import language_id as L
from sparkmatch.llm.queries import op9_language_id
from tests.llm.helpers import make_docs


def test_gradients_match_differences():
    rng = np.random.default_rng(0)
    p = {k: v.astype(np.float64) for k, v in L.init(3, 4).items()}
    x, y = rng.integers(0, 256, (6, 5)), rng.integers(0, 3, 5)
    mask = (np.arange(6)[:, None] < np.array([6, 6, 3, 5, 1])[None, :]).astype(np.float32)
    _, g = L.gradients(p, x, y, mask)
    for name in p:
        for _ in range(6):
            at = tuple(int(rng.integers(0, s)) for s in p[name].shape)
            if name[0] == "W":
                at = (int(x[0, 0]), at[1])
            keep, e = p[name][at], 1e-2
            p[name][at] = keep + e
            up, _ = L.gradients(p, x, y, mask)
            p[name][at] = keep - e
            down, _ = L.gradients(p, x, y, mask)
            p[name][at] = keep
            assert abs((up - down) / (2 * e) - g[name][at]) < 2e-3 + 0.05 * abs(g[name][at])


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").collect()}
    rows = op9_language_id(spark, sf).collect()
    assert len(rows) == len(lang) and all(0 <= r["score"] <= 1 for r in rows)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)
    held = [r["lang_pred"] == lang[r["doc_id"]] for r in rows if r["held_out"]]
    assert np.mean(held) > 0.98


def test_odd_rows(spark):
    docs = make_docs(spark, [None, "", "123 !!", "the of and hello", "x" * 200_000] * 2, {3: "en", 4: "de", 8: "en"}).selectExpr("*", "1 as row", "2 as score")
    got = L.identify(docs, L.train(["the of and"] * 5 + ["der die und"] * 5, ["en"] * 5 + ["de"] * 5, 20)).collect()
    pred = {r["row"]["doc_id"]: (r["lang_pred"], r["score"]) for r in got}
    assert len(got) == 10 and pred[0] == pred[1] == pred[2] == ("und", 0.0)
    assert pred[3][0] in ("en", "de") and pred[3] == pred[8]
    assert {r["lang_pred"] for r in L.identify(docs, L.train([], [])).collect()} == {"und"}
    assert L.identify(docs.limit(0), L.fit(docs.limit(0))).count() == 0


def test_languages_of_long_or_few_documents_are_learned(spark):
    import random

    rng = random.Random(3)
    words = {"aa": ["the", "of", "and", "was"], "bb": ["der", "die", "und", "nicht"], "cc": ["ka", "lo", "mi", "zu"]}
    text = lambda lang, n: " ".join(rng.choice(words[lang]) for _ in range(n))
    texts = {i: text("aa", 60) for i in range(300)} | {300 + i: text("bb", 60) for i in range(300)} | {700 + i: text("cc", 15_000) for i in range(6)}
    langs = {i: "aa" if i < 300 else "bb" if i < 600 else "cc" for i in texts}
    docs = make_docs(spark, texts, langs).union(make_docs(spark, {None: text("cc", 50)}, {None: "cc"}))
    params, names = L.fit(docs, limit=60)
    assert names == ["aa", "bb", "cc"]
    rows = L.identify(docs, (params, names)).withColumn("held", L.held_out(F.col("row.doc_id"))).collect()
    assert all(r["lang_pred"] == r["row"]["lang"] for r in rows) and len(rows) == len(texts) + 1
    assert [r["held"] for r in rows if r["row"]["doc_id"] is None] == [False]
