import re

from pyspark.sql import functions as F

from quartets.llm import decontam, knn, langid, licences, mixing, neardup, pseudonyms, sharding, urlfilter

KEY = "some key"


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (2 if i % 2 else 1)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def images(spark, texts):
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, _new string")
    return [r.text for r in pseudonyms.pseudonymise(docs, KEY).orderBy("doc_id").collect()]


def test_pseudonyms_keep_format_and_links(spark):
    card, phone, mail = "4111111111111111", "+1 (310) 555-4510", "ab.Cd7@mail.example.com"
    out = images(spark, [f"pay {card} now", f"{card}; call {phone}", f"{mail} on 2024-02-29 from 10.1.2.3", f"x {card[:4]}-{card[4:8]}-{card[8:12]}-{card[12:]}", "4111111111111112 2024-02-30", None, ""])
    new = re.search(r"\d{16}", out[0])[0]
    assert new != card and luhn(new) and new in out[1]
    assert phone not in out[1] and re.search(r"\+1 \([2-9]\d\d\) [2-9]\d\d-\d{4}", out[1])
    assert re.fullmatch(r"[a-z]{2}\.[A-Z][a-z]\d@mail\.example\.com on \d{4}-\d\d-\d\d from 10\.\d+\.\d+\.\d+", out[2])
    assert re.sub(r"\D", "", out[3]) == new and re.fullmatch(r"x (\d{4}-){3}\d{4}", out[3])
    assert out[4] == "4111111111111112 2024-02-30" and out[5] is None and out[6] == ""


def test_number_permutation_is_a_bijection(spark):
    n = 21 * 43
    rows = spark.range(n).select(pseudonyms.permuted_number(F.col("id"), 21, 43, KEY, "t").alias("x"))
    assert sorted(r.x for r in rows.collect()) == list(range(n))
    two = spark.range(1000).select(pseudonyms.permuted_text(F.lpad(F.col("id").cast("string"), 3, "0"), KEY, "t").alias("x"))
    assert two.distinct().count() == 1000


def test_licences(spark):
    mit = ". ".join(licences.TEXTS[k] for k in ("mit.grant", "mit.notice", "mit.warranty"))
    texts = ["Words.\nReleased under the MIT License.", "Licensed under the Apache License, Version 2.0.", "This work is licensed under CC BY-NC 4.0. More", mit.upper(), "the mit license", None, "", "This work is licensed under the GNU General Public License, version 3."]
    docs = spark.createDataFrame([(i, t, True) for i, t in enumerate(texts)], "doc_id long, text string, licensed boolean")
    got = [r.licences for r in licences.scan(docs).orderBy("doc_id").collect()]
    assert got == [["MIT"], ["Apache-2.0"], ["CC-BY-NC-4.0"], ["MIT"], [], [], [], ["GPL-3.0"]]


GPL = """This program is free software: you can redistribute it and/or modify
it under the terms of the GNU General Public License as published by
the Free Software Foundation, either version 3 of the License, or
(at your option) any later version.

This program is distributed in the hope that it will be useful,
but WITHOUT ANY WARRANTY; without even the implied warranty of
MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the
GNU General Public License for more details."""
APACHE = """Copyright 2020 Some Body

Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at

    http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law or agreed to in writing, software
distributed under the License is distributed on an "AS IS" BASIS."""
MIT = """MIT License

Copyright (c) 2020 Some Body

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR
IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL ..."""
BSD = """Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.

{}2{} Redistributions in binary form must reproduce the above copyright notice,
   this list of conditions and the following disclaimer in the documentation
   and/or other materials provided with the distribution."""
ENDORSE = """
3. Neither the name of the copyright holder nor the names of its
   contributors may be used to endorse or promote products derived from
   this software without specific prior written permission."""


def test_full_licence_texts(spark):
    def unwrapped(text):
        return "\n\n".join(" ".join(p.split()) for p in text.split("\n\n"))

    gpl = [["gpl.free", "gpl.hope"], ["GPL-3.0-or-later"]]
    apache = [["notice.Apache-2.0", "apache.use", "apache.copy"], ["Apache-2.0"]]
    bsd = ["bsd.grant", "bsd.source", "bsd.binary"]
    cases = []
    for text, want in (
        (GPL, gpl), (GPL.replace(":", ";"), gpl), (APACHE, apache), (MIT, [["mit.grant", "mit.notice", "mit.warranty"], ["MIT"]]),
        (BSD.format("", "."), [bsd, ["BSD-2-Clause"]]), (BSD.format("(", ")"), [bsd, ["BSD-2-Clause"]]), (BSD.format("", ".") + ENDORSE, [bsd + ["bsd.endorse"], ["BSD-3-Clause"]]),
    ):
        cases += [(t, want) for t in (text, unwrapped(text), text.replace("\n", "\r\n"), text.replace("\n", " \n"), "# " + text.replace("\n", "\n# "), "/*\n * " + text.replace("\n", "\n * ") + "\n */")]
    cases += [(" ".join(APACHE.split("\n", 2)[2].split()), apache), (" ".join(GPL.split()), gpl)]
    cases += [
        ("a line\nReleased under the MIT License\nmore words", [["notice.MIT"], ["MIT"]]),
        ("Released under\nCC BY 4.0", [["notice.CC-BY-4.0"], ["CC-BY-4.0"]]),
        ("Released under the\n\nMIT License", [[], []]), ("Released under. The MIT License", [[], []]), ("it is released under the MIT License", [[], []]),
        ("Released under the MIT License for now", [[], []]),
    ]
    docs = spark.createDataFrame([(i, t) for i, (t, _) in enumerate(cases)], "doc_id long, text string")
    got = [[r.licence_sentences, r.licences] for r in licences.scan(docs).orderBy("doc_id").collect()]
    for (text, want), found in zip(cases, got):
        assert found == want, text


def test_near_copies_join_and_others_do_not(spark):
    words = [f"w{i * 7919 % 997}" for i in range(300)]
    a, b, c = " ".join(words), " ".join(words[:-3] + ["new"]), " ".join(f"v{i}" for i in range(300))
    docs = spark.createDataFrame([(1, a), (2, b), (3, c), (4, a), (5, None), (6, "")], "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in neardup.class_table(docs).collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 1, 5: 5, 6: 6}
    assert {r.doc_id for r in neardup.keep_one(docs).collect()} == {1, 3, 5, 6}


def test_links_across_classes_equal_all_pairs(spark, monkeypatch):
    import numpy as np
    import pyarrow as pa
    import random

    from quartets.llm.common import utf8

    monkeypatch.setattr(neardup, "BLOCK", 8)
    monkeypatch.setattr(neardup, "FEW", 3)
    rnd = random.Random(11)
    base = [f"w{i}" for i in range(120)]
    texts = []
    for _ in range(80):
        words = list(base)
        for _ in range(rnd.randint(0, 5)):
            words[rnd.randrange(len(words))] = f"x{rnd.random()}"
        texts.append(" ".join(words + base[:6] * rnd.randint(0, 1)))
    doc, element, weight = neardup.counted(*neardup.shingles(*utf8(pa.array(texts))))
    bags = [((element[doc == i] << np.uint64(16)) | weight[doc == i].astype(np.uint64)) for i in range(len(texts))]
    signs = neardup.bands_of(neardup.sketch(doc, element, weight, len(texts)))
    up = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if (signs[i] == signs[j]).any() and neardup.probability_jaccard(bags[i], bags[j]) >= 0.8:
                a, b = up[i], up[j]
                up = [min(a, b) if x in (a, b) else x for x in up]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in neardup.class_table(docs).collect()}
    assert [got[i] for i in range(len(texts))] == up
    assert 1 < len(set(up)) < len(texts)


def test_decontamination(spark):
    item = " ".join(f"q{i}" for i in range(14))
    docs = spark.createDataFrame([(1, f"before words {item.upper()} after"), (2, "clean text"), (3, None)], "doc_id long, text string")
    items = spark.createDataFrame([(7, item), (8, None), (9, "")], "item_id long, text string")
    got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.contaminated) for r in decontam.item_report(docs, items).collect()}
    assert got == {1: (17, 14, 1, True), 2: (2, 0, 0, False), 3: (0, 0, 0, False)}


def test_mix_is_near_targets_and_repeats(spark):
    docs = spark.createDataFrame([(i, "w " * (i % 13), ["a", "b", None][i % 3]) for i in range(600)], "doc_id long, text string, source string")
    rows = mixing.mix_report(docs).collect()
    assert rows and sorted(map(tuple, rows)) == sorted(map(tuple, mixing.mix_report(docs).collect()))
    for target in {r.target for r in rows}:
        assert abs(sum(r.taken for r in rows if r.target == target) - target) <= 13
    assert all(r.taken <= 3 * r["size"] for r in rows)


def test_shards_fit(spark):
    docs = spark.createDataFrame([(i, "x" * (i % 50)) for i in range(500)] + [(1, None)], "doc_id long, text string")
    out = sharding.shard(docs, limit=400).collect()
    assert len(out) == 501 and all(r.shard_bytes <= 400 for r in out)


def test_languages_and_urls(spark):
    rows = [(i, ("the cat and the dog are here " if i % 2 else "der hund und die katze sind da ") * 5, "en" if i % 2 else "de") for i in range(200)] + [(900, None, None), (901, "12 34", None)]
    got = {r.doc_id: r.lang_pred for r in langid.language_report(spark.createDataFrame(rows, "doc_id long, text string, lang string")).collect()}
    assert got[900] == got[901] == "und" and sum(got[i] == ("en" if i % 2 else "de") for i in range(200)) >= 190
    urls = spark.createDataFrame([(1, "http://A.Example.org/es/1?x"), (2, None), (3, "nothing")], "page_id long, url string")
    out = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urlfilter.filter_urls(urls, [("allow", "org/"), ("block", "example.org/es/")]).collect()}
    assert out[1] == ("a.example.org", "/es/1", "example.org/es/", "block") and out[2][:3] == out[3][:3] == ("", "", None)


def test_top_k_equals_brute_force(spark):
    import random

    rnd = random.Random(5)
    vectors = [[rnd.uniform(-1, 1) for _ in range(8)] for _ in range(300)] + [[0.5] * 8] * 20
    rows = spark.createDataFrame([(i, v) for i, v in enumerate(vectors)] + [(900, None), (901, [float("nan")] * 8)], "vec_id long, embedding array<double>")
    some = rows.select("vec_id", knn.integral("embedding").alias("v"))
    out = knn.top_k(some, k=5, is_query=F.col("vec_id") % 50 == 0)
    whole = [[int(1024 * x // 1) for x in v] for v in vectors]
    want = set()
    for q in range(0, len(vectors), 50):
        best = sorted((-sum(a * b for a, b in zip(whole[q], v)), i) for i, v in enumerate(whole) if i != q)[:5]
        want |= {(q, k + 1, i, -s) for k, (s, i) in enumerate(best)}
    assert {(r.query_id, r.rank, r.vec_id, r.score) for r in out.collect()} == want


def test_top_k_of_a_repeated_query(spark):
    vectors = [(0, [3.0, 3.0])] * 20 + [(i, [1.0 / i, 1.0 - 1.0 / i]) for i in range(1, 30)]
    rows = spark.createDataFrame(vectors, "vec_id long, embedding array<double>").select("vec_id", knn.integral("embedding").alias("v"))
    got = [(r.rank, r.vec_id, r.score) for r in knn.top_k(rows, k=10, is_query=F.col("vec_id") == 0).orderBy("rank").collect()]
    whole = {i: [int(1024 * x // 1) for x in v] for i, v in vectors}
    best = sorted((-sum(a * b for a, b in zip(whole[0], whole[i])), i) for i in whole if i)[:10]
    assert got == [(k + 1, i, -s) for k, (s, i) in enumerate(best)]


def test_url_sections_of_crowded_and_deep_hosts(spark):
    def names(n, letter):
        return [letter * (i + 1) for i in range(n)]

    urls, marks = [], []
    for host, sections in (("few.org", names(24, "a")), ("many.org", names(60, "a"))):
        for s in sections:
            urls += [(host, f"/{s}/{page}") for page in names(6, "x")]
        marks += [(host, f"/{s}/{page}", s == "aaa") for s in sections for page in names(6, "x")]
    deep = "/d" * 10
    urls += [("deep.org", f"{deep}/{s}/{page}") for s in ("good", "fine", "bad") for page in names(9, "x")]
    marks += [("deep.org", f"{deep}/{s}/{page}", s == "bad") for s in ("good", "fine", "bad") for page in names(9, "x")]
    urls.append(("lone.org", "/e" * 300))
    pages = spark.createDataFrame([(i, f"http://{h}{p}") for i, (h, p) in enumerate(urls)], "page_id long, url string")
    labels = spark.createDataFrame(marks, "host string, path string, bad boolean")
    out = urlfilter.filter_urls(pages, [], labels=labels).collect()
    assert len(out) == len(urls)
    bad = {h + p for h, p, b in marks if b}
    assert {r.host + r.path for r in out if r.verdict == "block"} == bad
    assert {r.template for r in out if r.host == "lone.org"} == {"/e" * 300}
    assert {r.template for r in out if r.host == "deep.org"} == {f"{deep}/{s}/*" for s in ("good", "fine", "bad")}


def test_counts_beyond_16_bits(spark):
    import numpy as np

    texts = [("w " * 300_000 + " ".join(f"x{i}" for i in range(25_000))), "w " * 100_000]
    docs = spark.createDataFrame([(bytes([i]), t) for i, t in enumerate(texts)], "key binary, text string")
    a, b = (np.frombuffer(r.bag, np.uint64) for r in neardup.payloads(docs).orderBy("key").collect())
    assert abs(neardup.uncoded(b)[1].max() - 100_000) < 10 and neardup.uncoded(a)[1].max() > 299_900
    assert neardup.probability_jaccard(a, b) >= 0.8
    assert neardup.linked([a.tobytes(), b.tobytes()], ["a", "b"], np.array([0]), np.array([1]), 0.8) == [(0, 1)]
