import random

import duckdb

from sparkmatch.llm import line_dedup as L
from sparkmatch.llm.queries import op6_long_line_dedup
from tests.llm.helpers import make_docs


def slow_long_runs(texts, run, words, size):
    seen, gone = set(), {}
    for d in sorted(texts):
        ls = texts[d].split("\n")
        for i in range(len(ls)):
            for k in range(1, run + 1):
                w = tuple(ls[i : i + k])
                body = "\n".join(w)
                if len(w) == k and (k == run or len(body.split()) >= words or len(body.encode()) >= size):
                    if w in seen:
                        gone.setdefault(d, set()).update(range(i, i + k))
                    seen.add(w)
    return {d: "\n".join(x for i, x in enumerate(t.split("\n")) if i not in gone.get(d, ())) for d, t in texts.items()}


def test_long_lines_and_short_documents(spark):
    long, mid, wide = " ".join(f"w{i}" for i in range(60)), " ".join(f"v{i}" for i in range(30)), "\u5b57" * 140
    texts = {0: f"a\n{long}\nb", 1: long, 2: f"c\n{long}", 3: f"{mid}\n{mid}", 4: f"q\n{mid}\n{mid}\nr", 5: mid, 6: wide, 7: wide, 8: "", 9: "short", 10: "short"}
    rng = random.Random(3)
    texts |= {20 + i: "\n".join(rng.choice(["a", mid, long, "b c", "", wide]) for _ in range(rng.randint(1, 6))) for i in range(60)}
    docs = make_docs(spark, texts)
    got = {r["doc_id"]: r["text"] for r in L.line_dedup(docs, long_words=50).select("row.doc_id", "text").collect()}
    assert got == slow_long_runs(texts, 3, 50, L.LONG_BYTES)
    assert got[1] == "" and got[2] == "c" and got[4] == "q\nr" and got[5] == mid and got[7] == "" and got[10] == "short"
    assert L.line_dedup(make_docs(spark, [None]), long_words=50).collect()[0]["text"] is None


def test_query_equals_sql(spark):
    sf = "/root/testdata/sf0.01"
    with duckdb.connect() as c:
        c.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
        want = sorted(c.execute(L.LONG_ORACLE_SQL).fetchall())
        three = sum(r[2] for r in c.execute(L.ORACLE_SQL).fetchall())
    got = sorted(tuple(r) for r in op6_long_line_dedup(spark, sf).collect())
    assert got == want and sum(r[2] for r in got) > three
