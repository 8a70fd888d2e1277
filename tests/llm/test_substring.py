import hashlib
import random

import pytest

from roamzone.llm import substring


def docs(spark, texts):
    return spark.createDataFrame(list(texts.items()), "doc_id long, text string")


@pytest.mark.parametrize("seed", range(3))
def test_against_brute_force(spark, seed):
    rng = random.Random(seed)
    passage = [f"p{i}" for i in range(60)]
    texts = {}
    for i in range(40):
        words = [rng.choice("abcdefgh") * rng.randint(1, 2) for _ in range(rng.randint(0, 120))]
        for _ in range(rng.randint(0, 2)):
            a = rng.randrange(40)
            words[rng.randint(0, len(words)) : 0] = passage[a : a + rng.randint(15, 30)]
        if rng.random() < 0.1:
            words = ["same"] * rng.randint(10, 60)
        texts[i * 3 - 20] = " ".join(words)
    texts[500] = texts[-20]
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring.digests(substring.dedup(docs(spark, texts))).collect()}
    assert got == substring.brute_force(texts)


@pytest.mark.parametrize("span,piece", [(5, 2), (8, 8), (20, 10)])
def test_other_spans(spark, span, piece):
    rng = random.Random(span)
    texts = {i: " ".join(rng.choice("ab") for _ in range(60)) for i in range(12)}
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring.digests(substring.dedup(docs(spark, texts), span, piece)).collect()}
    assert got == substring.brute_force(texts, span)


def test_coordinates_that_do_not_fit_a_long(spark):
    texts = {-(2**62): "a " * 30, 2**62: "a " * 30}
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring.digests(substring.dedup(docs(spark, texts))).collect()}
    assert got == substring.brute_force(texts)


def test_odd_rows(odd_docs, no_docs):
    rows = substring.digests(substring.dedup(odd_docs)).collect()
    assert len(rows) == 10
    by = {r["doc_id"]: r for r in rows}
    assert by[3]["n_words"] == 0 and by[3]["kept_sha256"] == hashlib.sha256(b"").hexdigest()
    assert by[4]["n_words"] == 40_000 and by[4]["n_removed"] == 40_000 - 977  # only the first period stays
    assert substring.dedup(no_docs).count() == 0
    out = substring.strip_repeats(odd_docs.withColumnRenamed("key", "own"))
    assert out.columns == ["doc_id", "text", "own"]
    texts = {r["doc_id"]: r["text"] for r in out.collect()}
    assert texts[3] is None and texts[5] == "   \n\t " and len(texts) == 9
    assert substring.strip_repeats(no_docs).count() == 0


def test_strip_keeps_texts_without_repeats(spark):
    passage = " ".join(f"w{i}" for i in range(30))
    df = spark.createDataFrame([(1, f"a  b\n{passage}", 5, "x"), (2, f"c {passage} d", 5, "y")], "doc_id long, text string, n_chars long, source string")
    rows = {r["doc_id"]: r for r in substring.strip_repeats(df).collect()}
    assert rows[1]["text"] == f"a  b\n{passage}" and rows[2]["text"] == "c d" and rows[2]["n_chars"] == 3 and rows[2]["source"] == "y"


def test_spans_compact_and_verify(spark):
    passage = " ".join(f"w{i}" for i in range(50))
    texts = {1: f"head {passage} tail", 2: f"other\nwords  {passage}", 3: f"{passage} {passage}", 4: "nothing"}
    rows = sorted((r["doc_id"], r["start"], r["words"], r["source_id"], r["source_start"], r["verified"]) for r in substring.spans(docs(spark, texts)).collect())
    assert rows[:1] == [(2, 2, 50, 1, 1, True)] and (3, 0, 50, 1, 1, True) in rows and (3, 50, 50, 1, 1, True) in rows
    assert all(r[5] for r in rows)


def results(found):
    return [(r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring.digests(found).collect()]


def test_repeated_rows_of_a_copied_text(spark):
    words = [f"w{i}" for i in range(200)]
    rows = [(1, " ".join(words)), (2, " ".join(words[10:110])), (2, " ".join(words[10:110])), (3, " ".join(words[:150])), (3, " ".join(words[:150]))]
    got = results(substring.dedup(spark.createDataFrame(rows, "doc_id long, text string")))
    assert sorted((d, n, gone) for d, n, gone, _ in got) == [(1, 200, 0), (2, 100, 100), (2, 100, 100), (3, 150, 150), (3, 150, 150)]


@pytest.mark.parametrize("bound", [2, 5, 40])
def test_hot_minimizers(spark, monkeypatch, bound):
    monkeypatch.setattr(substring, "HOT_ROWS", bound)
    monkeypatch.setattr(substring, "TASK_ROWS", bound)
    rng = random.Random(bound)
    line = " ".join(f"l{i}" for i in range(26))
    copy = " ".join(f"c{i}" for i in range(70))
    texts = {i: " ".join([*(rng.choice("abc") for _ in range(rng.randint(0, 25))), line, *(rng.choice("abc") for _ in range(rng.randint(0, 25)))]) for i in range(60)}
    texts |= {100 + i: copy if i % 3 else f"x{i} {copy} y{i}" for i in range(30)}
    got = {d: rest for d, *rest in results(substring.dedup(docs(spark, texts)))}
    assert {d: tuple(r) for d, r in got.items()} == substring.brute_force(texts)


def test_false_repeats_are_refused(spark):
    once = spark.createDataFrame([(k, " ".join(f"{c}{i}" for i in range(40))) for k, c in enumerate("pqp")], "key long, text string")
    claim = lambda key, source: (key, [((0 << 8 | 21) << 2 | substring.COPY, source, 0 << 8 | 21)])
    forged = lambda *rows: spark.createDataFrame(list(rows), "key long, pieces array<struct<p: long, s: long, a: long>>")
    again = spark.createDataFrame([], "key long, again array<struct<at: long, s: long, a: long>>")
    right = substring.verified(once, once, forged(claim(2, 0)), again, 20).collect()
    assert {r["key"]: r["n_removed"] for r in right} == {0: 0, 1: 0, 2: 40}
    with pytest.raises(Exception, match="1 repeated spans differ from their sources"):
        substring.verified(once, once, forged(claim(1, 0), claim(2, 0)), again, 20).collect()


def test_spans_of_odd_rows(odd_docs, no_docs):
    found = substring.spans(odd_docs).collect()
    assert {(r["doc_id"], r["verified"]) for r in found} == {(4, True)}
    assert substring.spans(no_docs).count() == 0
