import random

from sparkmatch.llm import line_dedup as L
from sparkmatch.llm import url_rules as U
from tests.llm.helpers import make_docs


def slow_lines(texts, run=3):
    seen, gone = set(), {}
    for d in sorted(texts, key=lambda d: (d is not None, d)):
        if texts[d] is None:
            continue
        ls = texts[d].split("\n")
        for i in range(len(ls) - run + 1):
            w = tuple(ls[i : i + run])
            if w in seen:
                gone.setdefault(d, set()).update(range(i, i + run))
            seen.add(w)
    return {d: None if t is None else "\n".join(x for i, x in enumerate(t.split("\n")) if i not in gone.get(d, ())) for d, t in texts.items()}


def test_line_dedup_against_brute_force(spark):
    rng = random.Random(5)
    texts = {i: "\n".join(rng.choice("abcd") for _ in range(rng.randint(0, 12))) for i in range(80)}
    texts |= {80: None, 81: "", 82: "\n\n\n\n", 83: "q\n" * 3000, 84: "q\n" * 3000}
    docs = make_docs(spark, texts).selectExpr("*", "1 as id", "2 as th", "3 as starts")
    for run, gram in ((3, 2), (4, 2), (3, 3), (2, 1)):
        want = slow_lines(texts, run)
        got = L.line_dedup(docs, run=run, gram=gram).select("row.doc_id", "text", "n_lines", "n_removed").collect()
        assert {r["doc_id"]: r["text"] for r in got} == want
    assert L.line_dedup(docs.limit(0)).count() == 0


def test_line_dedup_repeated_rows(spark):
    docs = make_docs(spark, {1: "a\nb\nc"}).union(make_docs(spark, {1: "a\nb\nc", None: "x\na\nb\nc"}))
    got = sorted((r["row"]["doc_id"] or -1, r["text"]) for r in L.line_dedup(docs).collect())
    assert got == [(-1, "x\na\nb\nc"), (1, ""), (1, "")]


def slow_verdict(url, rules):
    if url is None or "://" not in url:
        return "", "", None
    rest = url.split("://", 1)[1]
    cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
    host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut])
    path = rest[cut:].split("?")[0].split("#")[0]
    fit = [(len(h + p), h + p) for h, p, _ in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return host, path, max(fit)[1] if fit else None


def test_url_rules_against_brute_force(spark):
    rng = random.Random(2)
    labels, paths = ["a", "b", "net", "example", "org", "x-y"], ["/", "/en/", "/en/a", "/de"]
    rules = {(".".join(rng.choices(labels, k=rng.randint(1, 3))), rng.choice(paths)): rng.choice(["allow", "block"]) for _ in range(40)}
    rules = [(h, p, v) for (h, p), v in rules.items()]
    urls = ["http://" + ".".join(rng.choices(labels, k=rng.randint(1, 4))) + rng.choice(["", *paths, "/en/abc?q", "#x", "?y/"]) for _ in range(300)]
    urls += [None, "", "net/", "http://", "HTTP://EXAMPLE.NET./en/", "x://net:80/", "http://net/en/", "http://net/en/", "a://\u00c9.net/"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").selectExpr("*", "url as host", "url as key", "1 as shard")
    for these in (rules, list(U.RULES), []):
        frame = U.rules_frame(spark, these)
        got = U.match_urls(pages, frame if these else frame.limit(0)).select("row.page_id", "host", "path", "rule", "verdict").collect()
        verdict = {h + p: v for h, p, v in these}
        assert len(got) == len(urls)
        for r in got:
            want = slow_verdict(urls[r["page_id"]], these)
            assert (r["host"], r["path"], r["rule"]) == want, urls[r["page_id"]]
            assert r["verdict"] == (verdict[want[2]] if want[2] else "allow")


def test_runs_are_maximal_and_joined_to_the_earliest(spark):
    texts = {1: "a\nb\nc\nd\ne", 2: "x\na\nb\nc\nd\ny\nc\nd\ne", 3: "b\nc\nd\ne\nb\nc\nd", 4: None, 5: ""}
    got = sorted(tuple(r) for r in L.repeated_runs(make_docs(spark, texts)).drop("th", "source_hash").collect())
    assert got == [(2, 1, 4, 1, 0), (2, 6, 3, 1, 2), (3, 0, 4, 1, 1), (3, 4, 3, 1, 1)]
