import hashlib
import random
import re
from collections import Counter

import numpy as np

from sparkmatch.llm import bwt_repeats as B
from tests.llm.helpers import make_docs


def slow(texts, depth=400):
    seen = Counter()
    raws = {d: (t or "").encode() for d, t in texts.items()}
    for raw in raws.values():
        seen.update(hashlib.md5(raw[i : i + depth]).digest() for i in range(len(raw) - depth + 1))
    out = {}
    for d, raw in raws.items():
        gone = bytearray(len(raw))
        for i in range(len(raw) - depth + 1):
            if seen[hashlib.md5(raw[i : i + depth]).digest()] > 1:
                gone[i : i + depth] = b"\1" * depth
        spans = sum(1 for i, g in enumerate(gone) if g and (not i or not gone[i - 1]))
        out[d] = (len(raw), sum(gone), spans, hashlib.sha256(bytes(c for c, g in zip(raw, gone) if not g)).hexdigest())
    return out


def test_merge_equals_direct_transform():
    rng = np.random.default_rng(3)
    for depth, n, letters in ((4, 60, 3), (3, 1, 2), (5, 200, 2), (2, 90, 9)):
        s = rng.integers(1, letters + 1, (n, depth)).astype(np.int32)
        direct = B.transform(s, np.arange(n))
        cut = max(1, n // 3)
        parts = [B.transform(s[i : i + cut], np.arange(i, min(n, i + cut))) for i in range(0, n, cut)]
        got = parts[0]
        for p in parts[1:]:
            got = B.merge(got, p, depth)
        assert np.array_equal(got.before, direct.before) and np.array_equal(got.owner, direct.owner)
        if len(parts) > 1:
            assert np.array_equal(got.shared, direct.shared)
        weight = rng.integers(1, 3, n)
        totals = Counter()
        for row, w in zip(map(bytes, s), weight.tolist()):
            totals[row] += w
        want = np.array([totals[bytes(r)] > 1 for r in s])
        assert np.array_equal(B.repeated(s, weight, 7), want)


def passages(seed):
    rng = random.Random(seed)
    words = ["the", "of", "and\n", "été", "stone", "river", "blue", "123", "\U0001f600"]
    text = lambda n: " ".join(rng.choice(words) + rng.choice("abcdefgh") for _ in range(n))
    shared = [text(110) for _ in range(4)]
    docs = {}
    for i in range(40):
        body = text(rng.randint(0, 150))
        if i % 2:
            p = rng.choice(shared)
            if i % 3 == 0:
                k = rng.randrange(len(p))
                p = p[:k] + "X" + p[k + 1 :]
            body += p[rng.randint(0, 90) :] + text(rng.randint(0, 60))
        docs[i] = body
    docs |= {40: None, 41: "", 42: "ab" * 700, 43: "z" * 399, 44: "z" * 399, 45: "q" * 400, 46: "q" * 400, 47: docs[3] + docs[3], 48: docs[5], 49: shared[0] * 3}
    return docs


def test_remove_against_brute_force(spark, monkeypatch):
    texts = passages(1)
    want = slow(texts)
    docs = make_docs(spark, texts).selectExpr("*", "1 as id", "2 as a", "3 as row")
    for hot in (4096, 2):
        got = {r["row"]["doc_id"]: r for r in B.remove_repeats(docs, hot_contexts=hot).collect()}
        assert {d: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for d, r in got.items()} == want
    assert got[40]["text"] is None and got[41]["text"] == "" and got[43]["text"] == "z" * 399 and got[45]["text"] == ""


def test_blocks_of_long_texts(spark, monkeypatch):
    monkeypatch.setattr(B, "BLOCK", 700)
    monkeypatch.setattr(B, "_HASH", {})
    rng = random.Random(4)
    p = "".join(rng.choice("abcdef") for _ in range(900))
    raw = ("".join(rng.choice("abcdef") for _ in range(1500)) + p + "x" + p).encode()
    parts = B.anchored_runs(np.frombuffer(raw, np.uint8))
    assert sum(int(x[4].sum()) for x in parts) == len(raw) - 399
    starts = np.concatenate([np.arange(f, f + n) for x in parts for f, n in zip(x[3], x[4])])
    assert np.array_equal(starts, np.arange(len(raw) - 399))


def test_repeated_rows_and_empty(spark):
    long = "".join(random.Random(9).choice("abcdef ") for _ in range(900))
    docs = make_docs(spark, {7: long}).union(make_docs(spark, {7: long, None: "short"}))
    got = sorted((r["row"]["doc_id"] or 0, r["n_removed"], r["n_spans"]) for r in B.remove_repeats(docs).collect())
    assert got == [(0, 0, 0), (7, 900, 1), (7, 900, 1)]
    assert B.remove_repeats(docs.limit(0)).count() == 0


def test_query(spark, sf):
    from sparkmatch.llm.queries import op5_suffix_array_dedup

    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in op5_suffix_array_dedup(spark, sf).collect()}
    assert got == slow(texts)


def test_sql_against_brute_force():
    import duckdb
    import pyarrow as pa

    texts = passages(2)
    con = duckdb.connect()
    con.register("documents", pa.table({"doc_id": pa.array(texts.keys(), pa.int64()), "text": pa.array(texts.values(), pa.string())}))
    assert {r[0]: r[1:] for r in con.execute(B.ORACLE_SQL).fetchall()} == slow(texts)


def slow_words(texts, depth=51):
    """Byte flags of the passages of ``depth`` words that occur elsewhere, and the words they cover."""
    spans = {d: [m.span() for m in re.finditer(rb"[^ \t\n\v\f\r]+", (t or "").encode())] for d, t in texts.items()}
    words = {d: [(texts[d] or "").encode()[a:b] for a, b in s] for d, s in spans.items()}
    seen = Counter(tuple(w[i : i + depth]) for w in words.values() for i in range(len(w) - depth + 1))
    out = {}
    for d, w in words.items():
        gone, count = bytearray(len((texts[d] or "").encode())), 0
        hit = [False] * len(w)
        for i in range(len(w) - depth + 1):
            if seen[tuple(w[i : i + depth])] > 1:
                hit[i : i + depth] = [True] * depth
        for i in range(len(w)):  # the words that are covered, and the space between two of them
            if hit[i]:
                a, b = spans[d][i][0], spans[d][i + 1][0] if i + 1 < len(w) and hit[i + 1] else spans[d][i][1]
                gone[a:b] = b"\1" * (b - a)
        out[d] = gone, sum(hit)
    return out


def slow_bytes(texts, depth=400):
    raws = {d: (t or "").encode() for d, t in texts.items()}
    seen = Counter(raw[i : i + depth] for raw in raws.values() for i in range(len(raw) - depth + 1))
    out = {}
    for d, raw in raws.items():
        out[d] = bytearray(len(raw))
        for i in range(len(raw) - depth + 1):
            if seen[raw[i : i + depth]] > 1:
                out[d][i : i + depth] = b"\1" * depth
    return out


def slow_kept(texts):
    """The texts without strings of 400 bytes and passages of 51 words that repeat."""
    by_bytes, by_words = slow_bytes(texts), slow_words(texts)
    return {
        d: None if t is None else bytes(c for c, x, y in zip(t.encode(), by_bytes[d], by_words[d][0]) if not x and not y).decode("utf-8", "ignore")
        for d, t in texts.items()}


def test_words_and_bytes_against_brute_force(spark):
    texts = passages(5)
    rng = random.Random(6)
    text = lambda n: " ".join("".join(rng.choice("aeioué") for _ in range(rng.randint(1, 5))) for _ in range(n))
    short = text(51)
    texts |= {50: text(9) + " " + short + " " + text(20), 51: short, 52: "\t" + short + "\n", 53: " ".join(short.split()[1:]), 54: "w " * 51, 55: "w " * 51, 56: "v " * 52, 57: " \n\t", 58: short.replace(" ", " \v ")}
    docs = make_docs(spark, texts).selectExpr("*", "1 as id", "2 as unit", "3 as spans")
    want, words = slow_kept(texts), slow_words(texts)
    assert words[51][1] == 51 and words[53][1] == 0 and words[56][1] == 52 and words[58][1] == 51
    for hot in (4096, 2):
        got = {r["row"]["doc_id"]: r["text"] for r in B.remove_repeats(docs, units=(B.BYTES, B.WORDS), hot_contexts=hot).collect()}
        assert got == want
    told = {r["row"]["doc_id"]: ((r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]), r["repeated_words"]) for r in B.remove_repeats(docs, counted=(B.WORDS,)).collect()}
    assert {d: t for d, (t, _) in told.items()} == slow(texts) and {d: n for d, (_, n) in told.items()} == {d: n for d, (_, n) in words.items()}


def test_words_of_blocks(monkeypatch):
    raw = ("ab  cdeé\n\tf " * 60 + "x" * 300 + " y").encode()
    want = B.words_of(raw)
    monkeypatch.setattr(B, "BLOCK", 64)
    got = B.words_of(raw)
    assert [raw[a:b] for a, b in zip(*got[:2])] == raw.split()
    assert np.array_equal(got[0], want[0]) and np.array_equal(got[2][:-2], want[2][:-2]) and len(set(got[2].tolist())) == len(set(raw.split()))


def test_intervals_find_most_windows():
    """The merged transform alone flags repeated windows only, and most of them where a passage is long."""
    rng = np.random.default_rng(8)
    unit = B.Unit("bytes", 60, 20, 4, 3, False)
    shared = rng.integers(97, 101, 700).astype(np.uint8)
    texts = [np.concatenate([rng.integers(97, 101, 90).astype(np.uint8), shared[a:], rng.integers(97, 101, 40).astype(np.uint8)]) for a in (0, 0, 100, 300)] + [np.full(300, 97, np.uint8)]
    windows, weight = np.array([len(t) - 59 for t in texts]), np.array([1] * 5)
    seen = Counter(bytes(t[i : i + 60]) for t in texts for i in range(len(t) - 59))
    want = np.concatenate([[seen[bytes(t[i : i + 60])] > 1 for i in range(len(t) - 59)] for t in texts])
    begins = np.concatenate([[0], np.cumsum([len(t) for t in texts])[:-1]])
    flags = B.interval_windows(np.concatenate(texts), begins, windows, weight, unit, 90)
    inner = np.concatenate([flags[b : b + n] for b, n in zip(begins, windows)])
    long = sum(windows[:4])  # the last text has a short period, and so no phrases: its windows are compared one by one
    assert not (inner & ~want).any() and inner[:long].sum() > 0.95 * want[:long].sum()
    assert np.array_equal(B.repeated_windows(texts, windows, weight, np.zeros(5, np.int64), unit), want)
    assert B.repeated_windows(texts[:1], windows[:1], np.array([2]), np.zeros(1, np.int64), unit).all()


def test_passage_sql_against_brute_force():
    import duckdb
    import pyarrow as pa

    texts = passages(2) | {60: "w " * 52}
    con = duckdb.connect()
    con.register("documents", pa.table({"doc_id": pa.array(texts.keys(), pa.int64()), "text": pa.array(texts.values(), pa.string())}))
    assert dict(con.execute(B.PASSAGE_SQL).fetchall()) == {d: n for d, (_, n) in slow_words(texts).items()}


def test_texts_side_by_side(monkeypatch):
    rng = np.random.default_rng(2)
    texts = [rng.integers(97, 100, n).astype(np.uint8) for n in (10, 400, 399, 950, 401, 2500, 0, 700)]
    monkeypatch.setattr(B, "BLOCK", 2000)
    got = {}
    for which, anchor, c1, c2, first, count, _ in B.runs_of_all(texts, B.BYTES):
        for row in zip(which.tolist(), first.tolist(), count.tolist(), anchor.tolist(), c1.tolist(), c2.tolist()):
            got.setdefault(row[0], []).append(row[1:])
    for i, t in enumerate(texts):
        want = [row for p in B.anchored_runs(t) for row in zip(p[3].tolist(), p[4].tolist(), p[0].tolist(), p[1].tolist(), p[2].tolist())]
        assert sorted(got.get(i, [])) == sorted(want)
