import corpus_pipeline as C
from sparkmatch.llm import language_id, packing
from sparkmatch.storage import durable
from tests.llm.helpers import make_docs
from tests.llm.test_bpe_packing import check_pieces, reference
from tests.llm.test_bwt import slow_kept
from tests.llm.test_native import slow_lines
from tests.llm.test_simhash import brute_components, slow_fingerprint


def test_stages_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = language_id.fit(docs)
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    label = dict(zip(texts, language_id.label(*model, list(texts.values()))))
    texts = {d: t for d, t in texts.items() if label[d][0] != "und" and label[d][1] >= C.MIN_SCORE}
    inputs = [docs]
    for i, (_, stage) in enumerate(C.STAGES):
        out = durable(stage(spark, inputs[-1], sf))
        if i < 4:
            assert out.columns == C.COLUMNS
        inputs.append(out)

    def held(i):
        return {r["doc_id"]: r["text"] for r in inputs[i].collect()}

    assert held(1) == texts
    texts = slow_lines(texts)
    assert held(2) == texts
    ids = sorted(texts)
    labels = brute_components([slow_fingerprint(texts[i]) for i in ids])
    texts = {d: texts[d] for k, d in enumerate(ids) if labels[k] == k}
    assert held(3) == texts
    got = held(4)
    assert got == slow_kept(texts)
    check_pieces(inputs[5].collect(), dict(zip(got, reference(list(got.values())))))
    assert C.run(spark, sf).count() == inputs[5].count()


def test_odd_documents(spark):
    docs = make_docs(spark, [None, "", "12", "the same words in a row here"] * 2 + ["z" * 50_000]).union(make_docs(spark, {3: "the same words in a row here", None: "the"}))
    for _, stage in C.STAGES:
        docs = durable(stage(spark, docs, ""))
    assert docs.columns[0] == "doc_id" and packing.cuts(5) == [(0, 4), (4, 1)]
    empty = make_docs(spark, [])
    for _, stage in C.STAGES:
        empty = durable(stage(spark, empty, ""))
    assert empty.count() == 0


def test_one_of_each_group_stays_whatever_the_ids(spark):
    far = ["the red house stood by the river and the men were free to go home", "eine ganz andere Geschichte von einem Hund und einer Katze im Garten", "la mer et le soleil sur la plage avec les enfants du village"]
    rows = make_docs(spark, {None: far[0], 5: far[1]}).union(make_docs(spark, {None: far[2], 5: far[0]})).union(make_docs(spark, {5: far[1], 7: far[2], 3: far[2], None: "!"}))
    got = sorted(((r["doc_id"], r["text"]) for r in C.keep_one_of_each_group(spark, rows, "").collect()), key=repr)
    assert got == sorted([(5, far[0]), (5, far[1]), (3, far[2]), (None, "!")], key=repr)
