import random

import pytest
from pyspark.sql import functions as F

from roamzone.llm import simhash
from roamzone.llm.components import components


def brute_components(values):
    parent = list(range(len(values)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(values)):
        for j in range(i):
            if (values[i] ^ values[j]).bit_count() <= 2:
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    return {v: min(values[j] for j in range(len(values)) if find(j) == find(i)) for i, v in enumerate(values)}


@pytest.mark.parametrize("bound", [1, 4, 1000])
def test_links_lose_nothing(spark, bound):
    rng = random.Random(bound)
    values = {rng.getrandbits(63) for _ in range(40)}
    for base in list(values)[:6]:  # chains and crowds of near fingerprints
        for _ in range(25):
            v = base
            for _ in range(rng.randint(1, 4)):
                v ^= 1 << rng.randrange(63)
            values.add(v)
    values = sorted(values)
    edges = simhash.links(spark.createDataFrame([(v,) for v in values], "fp long"), bound)
    assert all((r["u"] ^ r["v"]).bit_count() <= 2 for r in edges.collect())
    got = {r["node"]: r["root"] for r in components(edges).collect()}
    want = brute_components(values)
    assert {v: got.get(v, v) for v in values} == want


def test_any_six_positions_are_covered():
    from itertools import combinations

    sets = simhash.planes()
    assert len(set(sets)) == 14 and all(s.bit_count() == 4 for s in sets)
    for lost in combinations(range(8), 2):
        left = 0xFF & ~(1 << lost[0] | 1 << lost[1])
        union = 0
        for s in sets:
            union |= s if s & left == s else 0
        assert union == left


def test_groups_against_brute_force(spark):
    rng = random.Random(4)
    texts = {}
    for i in range(300):
        words = [rng.choice("abcdefghij") * rng.randint(1, 3) for _ in range(rng.choice([0, 1, 2, 4, 40, 300]))]
        if i and rng.random() < 0.5:  # a near copy of an earlier text
            words = texts[rng.choice(list(texts))].split()
            if words:
                words[rng.randrange(len(words))] = "zz"
        texts[i * 7 - 100] = " ".join(words)
    prints = {d: simhash.fingerprint(t.encode()) for d, t in texts.items()}
    of = brute_components(sorted(set(prints.values())))
    want = {d: (f"{p:016x}", min(e for e, r in prints.items() if of[r] == of[p])) for d, p in prints.items()}
    rows = simhash.groups(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()
    assert {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in rows} == want


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(50)] + [(100, 101), (7, 7)], "u long, v long")
    got = {r["node"]: r["root"] for r in components(edges).collect()}
    assert got == {**{i: 0 for i in range(51)}, 100: 100, 101: 100}
    assert components(edges.limit(0)).count() == 0


def test_fingerprint_against_bits():
    import xxhash

    words = b"One TWO three four five".lower().split()
    hashes = [xxhash.xxh64_intdigest(b" ".join(words[i : i + 3]), 42) for i in range(3)]
    want = sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > 3)
    assert simhash.fingerprint(b"One TWO  three\nfour five") == want
    assert simhash.fingerprint(b"") == 0
    assert simhash.fingerprint(b"A b") == xxhash.xxh64_intdigest(b"a b", 42)
    many = b" ".join(str(i).encode() for i in range(1000))
    assert simhash.fingerprint(many).bit_length() <= 64


def test_odd_rows(odd_docs, no_docs):
    rows = simhash.groups(odd_docs).collect()
    assert len(rows) == 10
    by = {r["doc_id"]: r for r in rows}
    assert by[2]["fingerprint"] == by[3]["fingerprint"] == "0" * 16
    assert by[6]["component_id"] == 1 and by[5]["component_id"] == by[3]["component_id"] == 2
    assert simhash.groups(no_docs).count() == 0
    kept = simhash.keep_one(odd_docs)
    assert kept.columns == odd_docs.columns
    assert sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 1, 2, 4, 7, 8]
    assert simhash.keep_one(no_docs).count() == 0
    assert kept.where(F.col("doc_id") == 4).count() == 1


def test_keep_one_judges_each_text_of_a_repeated_id(spark):
    one, two = " ".join(f"one{i}" for i in range(60)), " ".join(f"two{i}" for i in range(60))
    rows = [(1, one), (5, one), (5, two), (5, two), (None, one)]
    got = simhash.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r["doc_id"] or 0, r["text"]) for r in got) == [(0, one), (1, one), (5, two)]
