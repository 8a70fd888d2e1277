import hashlib

import numpy as np
import xxhash

from roamzone.llm import licenses, quality, spotsigs
from roamzone.llm.common import documents, table


def test_quality_on_held_out_labels(spark):
    sf = "/root/testdata/sf0.01"
    rows = {r["doc_id"]: r for r in quality.fit_and_score(documents(spark, sf), table(spark, sf, "labels")).collect()}
    labels = [(rows[r["doc_id"]], r["quality"]) for r in table(spark, sf, "labels").collect()]
    held = [(r["score"], q) for r, q in labels if r["held_out"]]
    good, bad = [s for s, q in held if q == 1], [s for s, q in held if q == 0]
    assert np.mean([[g > b for b in bad] for g in good]) > 0.95
    assert np.mean([r["predicted"] == 1 for r, q in labels if q == 1]) > 0.98


def test_quality_without_labels_and_odd_rows(spark, odd_docs, no_docs):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert {r["score"] for r in quality.fit_and_score(odd_docs, none).collect()} == {0.5}
    some = spark.createDataFrame([(1, 1, 0), (4, 0, 0), (None, 1, 0), (7, None, 0), (8, 1, 0)], "doc_id long, quality int, toxic int")
    rows = quality.fit_and_score(odd_docs, some).collect()
    assert len(rows) == 10 and all(0 <= r["score"] <= 1 for r in rows)
    assert quality.fit_and_score(no_docs, some).count() == 0
    assert quality.keep_good(odd_docs, some).columns == odd_docs.columns
    assert quality.keep_good(no_docs, some).count() == 0


def test_nonnegative_risk_learns_without_negatives():
    rng = np.random.default_rng(1)
    positive = rng.normal(1, 1, (300, 4)).astype(np.float32)
    unlabelled = np.concatenate([rng.normal(1, 1, (300, 4)), rng.normal(-1, 1, (300, 4))]).astype(np.float32)
    model = quality.nn_risk_fit(positive, unlabelled, 0.5)
    margin = model.margin(unlabelled)
    assert (margin[:300] > 0).mean() > 0.85 and (margin[300:] < 0).mean() > 0.85


def test_licences(spark, odd_docs, no_docs):
    model = licenses.train()
    held, truth = licenses.worn_copies(99, 6)
    right = [model.paragraph(" ".join(t))[0] == licenses.CLASSES[c] for t, c in zip(held, truth, strict=True)]
    assert np.mean(right) > 0.9
    assert model.paragraph("The license plate was lost in the public garden.")[0] == licenses.UNKNOWN
    text = "prose\nLicensed under CC BY-NC 4.0.\nmore\nReleased under the MIT License.\nlicensed plumber"
    docs = spark.createDataFrame([(1, text), (2, "nothing here"), (3, None)], "doc_id long, text string")
    rows = {r["doc_id"]: r for r in licenses.scan(docs).collect()}
    assert rows[1]["families"] == ["CC-BY-NC", "MIT"] and rows[1]["n_statements"] == 2 and rows[1]["n_unknown"] == 1
    assert rows[2]["family"] is None and rows[3]["n_statements"] == 0
    assert licenses.scan(odd_docs).count() == 10 and licenses.scan(no_docs).count() == 0


def test_licences_on_the_table(spark):
    sf = "/root/testdata/sf0.01"
    got = {r["doc_id"]: r["families"] for r in licenses.scan(documents(spark, sf)).collect()}
    known = {"MIT License": "MIT", "Apache License": "Apache-2.0", "GNU General Public License": "GPL", "CC BY-NC 4.0": "CC-BY-NC"}
    for r in documents(spark, sf).collect():
        assert got[r["doc_id"]] == sorted({f for phrase, f in known.items() if phrase in (r["text"] or "")})


def test_wrapped_licences_and_titles(spark):
    mit = "Permission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files to deal\nin the Software without restriction, including"
    bsd = "Redistribution and use in source and binary forms, with or without\nmodification, are permitted provided that the following conditions\nare met:"
    gpl = "This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by\nthe Free Software Foundation, either version 3"
    texts = [mit, bsd, gpl, "MIT License\n\nCopyright", "Distributed under GPLv3", "Licensing: MIT", "GNU Lesser General\nPublic License", "some words " * 50 + "are released under the MIT\nlicense" + " and others" * 50]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["families"] for r in licenses.scan(docs).collect()}
    assert [got[i] for i in range(len(texts))] == [["MIT"], ["BSD"], ["GPL"], ["MIT"], ["GPL"], ["MIT"], ["LGPL"], ["MIT"]]


def reference_signatures(text):
    import re

    words = [w for w in re.split(r"[^\w]+|_", text.lower()) if w]
    anchors = [i for i, w in enumerate(words) if w in spotsigs.ANCHORS]
    content = [w for w in words if w not in spotsigs.ANCHORS]

    def h(*parts):
        seed = 42
        for p in parts:
            if p is not None:
                seed = xxhash.xxh64_intdigest(p.encode(), seed)
        return seed & 0xFFFFFFFF

    at = lambda xs, i: xs[i] if i < len(xs) else None
    if words:
        return {h(words[a], at(content, a - j), at(content, a - j + 1)) for j, a in enumerate(anchors)} | {h(w, at(words, i + 1)) for i, w in enumerate(words)}
    return {h(text)} if text else set()


def test_spot_signatures(spark, odd_docs, no_docs):
    plain = odd_docs.where("doc_id is not null and doc_id <> 6 and doc_id <> 8")
    rows = {r["doc_id"]: r for r in spotsigs.neighbours(plain).collect()}
    texts = {r["doc_id"]: r["text"] or "" for r in plain.collect()}
    order = sorted(texts)
    like = lambda a, b: 1.0 if not a and not b else len(a & b) / len(a | b)
    for i, d in enumerate(order):
        own, nxt = texts[d], texts[order[(i + 1) % len(order)]]
        q = len(own) // 4
        edited = own[: len(own) - q] + nxt[:q]
        a, b, c = map(reference_signatures, (own, edited, nxt))
        r = rows[d]
        assert r["n_chars"] == len(own) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert r["fingerprint"] == " ".join(map(str, sorted(a))) and r["edited_fingerprint"] == " ".join(map(str, sorted(b)))
        assert abs(r["near_edited"] - like(a, b)) < 1e-12 and abs(r["near_next"] - like(a, c)) < 1e-12
    assert spotsigs.neighbours(odd_docs).count() == 10 and spotsigs.neighbours(no_docs).count() == 0
    assert spotsigs.neighbours(odd_docs.where("doc_id = 1")).first()["near_next"] == 1.0


def test_an_anchor_more_changes_a_set_gradually(spark, tmp_path):
    from roamzone.llm.queries import QUERIES

    plain = " ".join(f"word{i}" for i in range(100))
    tail = " ".join(f"the item{i}" for i in range(60))
    docs = spark.createDataFrame([(1, plain), (2, tail)], "doc_id long, text string")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    near = {r["doc_id"]: r["near_edited"] for r in QUERIES["op6_spotsigs"](spark, str(tmp_path)).collect()}
    assert 0.4 < near[1] < 1 and 0.4 < near[2] < 1
    two = spark.createDataFrame([(1, f"the {plain} of"), (2, f"the {plain} of the")], "doc_id long, text string")
    assert spotsigs.matches(two, 0.8)[0].count() == 1


def test_next_documents_over_buckets(spark):
    docs = spark.createDataFrame([(i * i, f"text {i}") for i in range(300)], "doc_id long, text string")
    rows, window = spotsigs.with_next(docs, rows_in_bucket=10)
    from pyspark.sql import functions as F

    got = {r["doc_id"]: r["n"] for r in rows.withColumn("n", F.lead("text").over(window)).where("extra = 0").collect()}
    assert got == {i * i: f"text {(i + 1) % 300}" for i in range(300)}


def test_spot_matches(spark):
    base = " ".join(f"the item{i} was seen{i}" for i in range(40))
    docs = spark.createDataFrame([(1, base), (2, base), (3, base + " and a tail"), (4, "the other was of a kind that is not here")], "doc_id long, text string")
    pairs, membership = spotsigs.matches(docs, 0.8)
    assert [(r["a"], r["b"]) for r in pairs.collect()] == [(1, 3)]
    assert {r["doc_id"]: r["class"] for r in membership.collect()} == {1: 1, 2: 1, 3: 3, 4: 4}


def test_unknown_class_is_calibrated():
    model = licenses.train()
    held, truth = licenses.worn_copies(123, 9)
    p = np.array([model.probabilities(t) for t in held])
    best, right = p.max(axis=1), p.argmax(axis=1) == np.array(truth)
    assert right.mean() > 0.93 and abs(best.mean() - right.mean()) < 0.06
    unknown = np.array(truth) == len(licenses.CLASSES) - 1
    assert (p[unknown].argmax(axis=1) == len(licenses.CLASSES) - 1).mean() > 0.9


def test_source_file_headers(spark):
    headers = {
        "Apache-2.0": "# Licensed under the Apache License, Version 2.0 (the \"License\");\n# you may not use this file except in compliance with the License.\n# You may obtain a copy of the License at\n#\n#     http://www.apache.org/licenses/LICENSE-2.0\n#\n# Unless required by applicable law or agreed to in writing, software\n# distributed under the License is distributed on an \"AS IS\" BASIS,\n# WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
        "MIT": "/* Permission is hereby granted, free of charge, to any person obtaining a copy\n * of this software and associated documentation files (the \"Software\"), to deal\n * in the Software without restriction, including without limitation the rights\n * to use, copy, modify, merge, publish, distribute, sublicense, and/or sell\n * copies of the Software, and to permit persons to whom the Software is\n * furnished to do so, subject to the following conditions: */",
        "BSD": " * Redistribution and use in source and binary forms, with or without\n * modification, are permitted provided that the following conditions\n * are met:\n * 1. Redistributions of source code must retain the above copyright\n *    notice, this list of conditions and the following disclaimer.",
        "LGPL": "// This library is free software; you can redistribute it and/or\n// modify it under the terms of the GNU Lesser General Public\n// License as published by the Free Software Foundation; either\n// version 2.1 of the License, or (at your option) any later version.",
        "AGPL": "This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU Affero General Public License as\npublished by the Free Software Foundation, either version 3",
        "GPL": "    This program is distributed in the hope that it will be useful,\n    but WITHOUT ANY WARRANTY; without even the implied warranty of\n    MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the\n    GNU General Public License for more details.",
        "ISC": "Permission to use, copy, modify, and distribute this software for any\npurpose with or without fee is hereby granted, provided that the above\ncopyright notice and this permission notice appear in all copies.",
        "EPL": "This program and the accompanying materials are made\navailable under the terms of the Eclipse Public License 2.0",
    }
    docs = spark.createDataFrame([(i, f"some code\n\n{t}\n\nmore code") for i, t in enumerate(headers.values())], "doc_id long, text string")
    got = {r["doc_id"]: r["families"] for r in licenses.scan(docs).collect()}
    assert [got[i] for i in range(len(headers))] == [[f] for f in headers]


def test_whole_templates_are_always_found(spark):
    rng = np.random.default_rng(5)
    prose = [w for t in licenses.ORDINARY for w in licenses.words(t)] + [f"word{i}" for i in range(400)]
    cases = [(f, t) for f, ts in licenses.TEMPLATES.items() for t in ts]
    around = [(" ".join(rng.choice(prose, rng.integers(0, 90))), " ".join(rng.choice(prose, rng.integers(0, 90)))) for _ in cases]
    docs = spark.createDataFrame([(i, f"{a}\n{t}\n{b}") for i, ((_, t), (a, b)) in enumerate(zip(cases, around, strict=True))], "doc_id long, text string")
    got = {r["doc_id"]: r["families"] for r in licenses.scan(docs).collect()}
    missed = [t for i, (f, t) in enumerate(cases) if f not in got[i]]
    assert not missed


def test_prior_of_a_known_mixture():
    rng = np.random.default_rng(2)
    for share in (0.2, 0.6, 0.9):
        positive = rng.normal(1.5, 1, (800, 5)).astype(np.float32)
        n = int(1600 * share)
        unlabelled = np.concatenate([rng.normal(1.5, 1, (n, 5)), rng.normal(-1.5, 1, (1600 - n, 5))]).astype(np.float32)
        unlabelled = unlabelled[rng.permutation(1600)]
        assert abs(quality.class_prior(positive, unlabelled) - share) < 0.06


def test_spot_matches_against_brute_force(spark):
    rng = np.random.default_rng(8)
    texts = {1: "", 2: None, 3: "...", 4: "..."}
    for i in range(10, 90):
        words = [str(w) for w in rng.choice(["the", "of", "and", *(f"c{k}" for k in range(60))], rng.integers(1, 60))]
        if i > 30 and rng.random() < 0.6:
            words = (texts[int(rng.integers(10, i))] or "").split()
            words[int(rng.integers(0, len(words)))] = "changed"
        texts[i] = " ".join(words)
    pairs, membership = spotsigs.matches(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), 0.7)
    sets = {d: reference_signatures(t or "") for d, t in texts.items()}
    classes = {d: min(e for e in sets if sets[e] == sets[d]) for d in sets}
    assert {r["doc_id"]: r["class"] for r in membership.collect()} == classes
    heads = sorted(set(classes.values()))
    want = {(a, b) for a in heads for b in heads if a < b and sets[a] and sets[b] and len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= 0.7}
    assert {(r["a"], r["b"]) for r in pairs.collect()} == want and want
