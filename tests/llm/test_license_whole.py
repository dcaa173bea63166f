import numpy as np

from sparkmatch.llm import license_scan as L
from tests.llm.helpers import make_docs


def test_notices_without_stems_are_scored():
    m = L.Scanner(["the red house stood by the river and the men were free"] * 50)
    for text, family, sure in (
        ("Content available under CC BY-SA 4.0", "CC-BY-SA", True), ("Unauthorized copying of this file is strictly prohibited.", "proprietary", True),
        ("All rights reserved.", "proprietary", False), ("Released under MPL 2.0", "MPL-2.0", False),
    ):
        got = m.paragraph(text)
        assert got and got[0] == family and (got[2] >= L.AGREE or not sure), (text, got)


def test_bound_leaves_no_hit_out():
    m, rng = L.Scanner([]), np.random.default_rng(4)
    words = [w for ts in L.TEMPLATES.values() for t in ts for w in t.split()] + ["house", "river"] * 20
    for _ in range(600):
        text = " ".join(rng.choice(words, rng.integers(1, 9)))
        present = {g for g in L.grams(text) if g in m.column}
        assert m.present(text) == present
        p = m._probability((m.features(text) @ m.weights[:-1] + m.weights[-1])[None])[0]
        hit = p.argmax() < len(m.families) - 1 and p.max() >= m.level + 1e-3 and present
        assert not hit or m.judge(present) is not None


def test_wrapped_notices(spark):
    wrapped = "This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by\nthe Free Software Foundation, either version 2 of the License, or\nany later version."
    docs = make_docs(spark, [f"the house\n\n{wrapped}\n\nthe river", "Copyright 2020 Ann\nAll rights reserved.\nthe river"])
    got = {r["doc_id"]: r["hits"] for r in L.scan(docs, L.fit(docs)).collect()}
    assert [(h["paragraph"], h["lines"]) for h in got[0] if h["family"] == "GPL" and h["confirmed"] and h["lines"] > 1] == [(2, 4)]
    assert [h["paragraph"] for h in got[1] if h["family"] == "proprietary" and h["lines"] == 1] == [1]
