import hashlib
import random
import zlib

import numpy as np
from sparkmatch import _tokenizer_assets as P
from tokenizers import Tokenizer

from sparkmatch.llm import bpe, packing
from sparkmatch.llm.queries import op3_bpe_round_trip, op8_power_of_two_packing
from tests.llm.helpers import make_docs

PATH = P.path("byte_bpe_50k.json")
REF = Tokenizer.from_file(PATH)
ODD = ["", " ", "<|endoftext|>", "a<|endoftext|> b<|endoftext|><|endoftext|>", "don't DON'T  x\n\n y\t", "\u00e9\u00e8 \U0001f600 \u4e2d\u6587 123 456,789", "a" * 5000, "\x00\x01", "ab" * 40 + "c" * 33, "=" * 129, "\u2028 \u3000x", "'ll've"]


def reference(texts):
    return [e.ids for e in REF.encode_batch([t or "" for t in texts], add_special_tokens=False)]


def test_encode_odd_texts():
    rng = random.Random(0)
    texts = ODD + ["".join(rng.choice("abcdefgh '\u00e9\n1,.") for _ in range(rng.randint(0, 300))) for _ in range(200)]
    b = bpe.ByteBPE(PATH)
    got = b.encode_batch(texts)
    assert got == reference(texts)
    for ids, t in zip(got, texts):
        assert b.decode(ids) == t == REF.decode(ids, skip_special_tokens=False)
    for w in ["hello", "a" * 70, "abcabcabc" * 30, "x"]:
        assert [*b._merge_long(w.encode())] == reference([w])[0]
    assert b.decode([0x80 + 60]) == REF.decode([0x80 + 60])


def test_query_against_library(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    ids = dict(zip((r["doc_id"] for r in docs), reference([r["text"] for r in docs])))
    for r in op3_bpe_round_trip(spark, sf).collect():
        i = ids[r["doc_id"]]
        assert r["n_tokens"] == len(i)
        assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, i)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(REF.decode(i, skip_special_tokens=False).encode()).hexdigest()


def check_pieces(rows, ids):
    seq = {}
    by = {}
    for r in rows:
        by.setdefault(r["doc_id"], []).append(r)
        seq.setdefault(r["sequence_id"], []).append(r)
    assert set(by) == set(ids)
    for d, pieces in by.items():
        full, at = [*ids[d], 1], 0
        for r in sorted(pieces, key=lambda r: r["start"]):
            assert r["start"] == at and r["length"] & (r["length"] - 1) == 0 and r["length"] <= 2048 and r["doc_tokens"] == len(full)
            part = np.array(full[at : at + r["length"]], "<u4")
            assert r["ids_crc32"] == zlib.crc32(part.tobytes())
            at += r["length"]
        assert at == len(full)
    assert all(len(s) == 1 and s[0]["offset"] == 0 for s in seq.values())


def test_packing_query(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    ids = dict(zip((r["doc_id"] for r in docs), reference([r["text"] for r in docs])))
    check_pieces(op8_power_of_two_packing(spark, sf).collect(), ids)


def test_odd_rows(spark):
    texts = [None, *ODD]
    docs = make_docs(spark, texts).selectExpr("*", "1 as length", "2 as ids")
    check_pieces(packing.pack(docs, PATH).collect(), dict(enumerate(reference(texts))))
    got = {r["doc_id"]: r["ids"] for r in bpe.encode(docs, PATH).collect()}
    assert got == dict(enumerate(reference(texts)))
    assert packing.pack(docs.limit(0), PATH).count() == 0 and bpe.encode(docs.limit(0), PATH).count() == 0


def test_batches_hold_one_length(spark, sf):
    pieces = packing.pack(spark.read.parquet(f"{sf}/documents.parquet"), PATH)
    rows = packing.batches(pieces, 4096).groupBy("batch").agg({"length": "sum", "bucket": "min"}).collect()
    assert rows and all(r["sum(length)"] <= 4096 for r in rows)


def test_vocabulary_out_of_merge_order_raises(tmp_path):
    import json

    from sparkmatch import _tokenizer_assets
    import pytest

    with open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8") as f:
        spec = json.load(f)
    spec["model"]["merges"][100:102] = spec["model"]["merges"][101:99:-1]
    bad = tmp_path / "v.json"
    bad.write_text(json.dumps(spec))
    with pytest.raises(ValueError, match="merges"):
        packing._Ids(str(bad))
