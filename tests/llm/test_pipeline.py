import hashlib

import corpus_pipeline as pipeline
from roamzone.llm import quality, simhash, substring
from roamzone.llm.common import documents, table


def test_stages_one_by_one(spark, sf):
    docs = documents(spark, sf)
    good = pipeline.good_documents(spark, docs, sf).cache()
    scores = {r["doc_id"]: r["predicted"] for r in quality.fit_and_score(docs, table(spark, sf, "labels")).collect()}
    assert {r["doc_id"] for r in good.select("doc_id").collect()} == {d for d, p in scores.items() if p}
    one = pipeline.one_of_each(spark, good, sf).cache()
    groups = simhash.groups(good).collect()
    assert sorted(r["doc_id"] for r in one.select("doc_id").collect()) == sorted({r["component_id"] for r in groups})
    left = pipeline.without_repeats(spark, one, sf)
    assert good.columns == one.columns == left.columns == docs.columns
    texts = {r["doc_id"]: r["text"] for r in one.collect()}
    want = substring.brute_force(texts)
    for r in left.collect():
        n, gone, digest = want[r["doc_id"]]
        assert r["text"] == texts[r["doc_id"]] if not gone else hashlib.sha256(r["text"].encode()).hexdigest() == digest
        assert r["n_chars"] == len(r["text"])


def test_whole_pipeline(spark, sf):
    rows = pipeline.run(spark, sf).collect()
    assert [n for n, _ in pipeline.STAGES] == ["quality classifier", "SimHash near-dedup", "substring dedup", "best-fit packing"]
    ends = {}
    for r in sorted(rows, key=lambda r: (r["sequence_id"], r["offset"])):
        assert r["offset"] == ends.get(r["sequence_id"], 0)
        ends[r["sequence_id"]] = r["offset"] + r["length"]
    assert max(ends.values()) <= 4096


def test_odd_and_empty_documents(spark, sf, odd_docs, no_docs):
    shaped = lambda df: df.selectExpr("doc_id", "text", "'en' as lang", "'s' as source", "cast(length(text) as long) as n_chars")
    for docs in (shaped(odd_docs), shaped(no_docs)):
        for _, stage in pipeline.STAGES:
            docs = stage(spark, docs, sf)
        docs.count()
