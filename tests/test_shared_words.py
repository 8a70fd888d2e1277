from pyspark.sql import functions as F

from roamzone.operators import general


def test_documents_meet_passages_without_a_cross_join(spark):
    """Repeated words, empty and null texts and passages, ties by id, and a passage that shares nothing."""
    texts = ["a b c", "A b", "", None, "x y z", "a a a", "b c d e f", "a b c"]
    docs = spark.createDataFrame([(i, 100.0 * (i % 3), 50.0, t) for i, t in enumerate(texts)], "oid long, x double, y double, text string")
    wanted = spark.createDataFrame([(0, "a b"), (1, ""), (2, "nothing shared"), (3, "c b a C")], "qid long, passage string")
    at = wanted.select("qid", (F.col("qid") * 90.0).alias("x"), F.lit(10.0).alias("y"))
    found = general.spatio_textual(docs, wanted, at, 4)
    assert "NestedLoop" not in found._jdf.queryExecution().executedPlan().toString()
    pairs = docs.crossJoin(wanted.join(at.withColumnsRenamed({"x": "qx", "y": "qy"}), "qid"))
    dist = F.sqrt((F.col("x") - F.col("qx")) ** 2 + (F.col("y") - F.col("qy")) ** 2) / 5000.0
    rows = pairs.select("qid", "oid", (dist / (general.jaccard(general.terms(F.col("text")), general.terms(F.col("passage"))) + 0.01)).alias("score")).collect()
    want = [(q, n + 1, oid) for q in range(4) for n, (_, oid) in enumerate(sorted((round(r["score"], 12), r["oid"]) for r in rows if r["qid"] == q)[:4])]
    assert sorted((r["qid"], r["rank"], r["oid"]) for r in found.collect()) == want
