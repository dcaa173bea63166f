from sparkmatch.llm import license_scan as L
from sparkmatch.llm.queries import op2_license_scan
from tests.llm.helpers import make_docs

PLANTED = {
    "Licensed under CC BY-NC 4.0.": "CC-BY-NC",
    "This work is licensed under the GNU General Public License, version 3.": "GPL",
    "Licensed under the Apache License, Version 2.0.": "Apache-2.0",
    "Released under the MIT License.": "MIT",
}


def test_held_out_wordings_and_near_misses():
    m = L.Scanner(["the red house stood by the river and the men were free"] * 50)
    for text, family in {
        **PLANTED,
        "Code is released under the terms of the MIT License": "MIT",
        "this file is licensed under the Apache License, version 2.0": "Apache-2.0",
        "It is licensed under the GNU Affero General Public License version 3": "AGPL",
        "Licensed under CC BY-SA 4.0": "CC-BY-SA",
        "subject to the terms of the Mozilla Public License, v. 2.0": "MPL-2.0",
    }.items():
        got = m.paragraph(text)
        assert got and got[0] == family, (text, got)
    for text in [*L.NEAR_MISSES, "", "the of and", "my driving license expired", "general version of the public work"]:
        got = m.paragraph(text)
        assert got is None or got[2] < L.AGREE, (text, got)


def test_query_finds_planted_lines(spark):
    sf = "/root/testdata/sf0.01"
    want = {}
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        want[r["doc_id"]] = sorted({f for line, f in PLANTED.items() if line in r["text"].split("\n")})
    got = {r["doc_id"]: r for r in op2_license_scan(spark, sf).collect()}
    assert set(got) == set(want) and any(want.values())
    assert {d: [x for x in r["families"].split(",") if x] for d, r in got.items()} == want


def test_odd_rows(spark):
    docs = make_docs(spark, [None, "", "\n\n", "x" * 300_000, "Released under the MIT License.\n" * 3, "Released under the MIT License."] * 2).selectExpr("*", "1 as hits")
    m = L.fit(docs)
    got = [(r["doc_id"], r["n_paragraphs"], [(h["paragraph"], h["family"], h["confirmed"]) for h in r["hits"]]) for r in L.scan(docs, m).collect()]
    by = {d: (n, h) for d, n, h in got}
    assert by[0] == (0, []) == by[1] and by[2] == (3, []) and by[3] == (1, [])
    assert by[4] == (4, [(i, "MIT", True) for i in range(3)]) and by[11] == (1, [(0, "MIT", True)])
    assert L.scan(docs.limit(0), L.fit(docs.limit(0))).count() == 0
