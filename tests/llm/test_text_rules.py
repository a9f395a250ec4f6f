import hashlib
import math
import re
import textwrap
import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from recurra.llm import boosting, license_scan, lm_scoring, pii


def luhn(d):
    return sum(x * 2 - 9 * (x > 4) if i % 2 else x for i, x in enumerate(int(c) for c in reversed(d))) % 10 == 0


def base_spans(text):
    out, only = [], lambda s: re.sub("[^0-9]", "", s)
    out += [(m.start(), 0, m.end(), "email") for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [(m.start(), 1, m.end(), "ip") for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m.group().split("."))]
    out += [(m.start(), 2, m.end(), "card") for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text) if 14 <= len(only(m.group())) <= 19 and luhn(only(m.group()))]
    out += [(m.start(), 3, m.end(), "phone") for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 10 <= len(only(m.group())) <= 15]
    return sorted(out)


TEXTS = [
    "write to a.b@c.de or x@y and q@w.e_r@t.yz now", "ip 01.002.0000003.255 999.1.1.1 1.2.3.4.5.6.7.8 0.0.0.256", "card 4111 1111-1111 1111 and 4111111111111112", "+1 (212) 555-0000 or +49 30 1234567890123 or +1-2",
    "é😀 m@n.op 😀 1.2.3.4", "x" * 200 + "@" + "1.2.3.4 " * 300, None, "", "a@b..c a@b.c. @b.c a@.c +", "9" * 5000 + " " + "1 " * 3000, "token = \"04dbebab91ab85687d33eeaaf9ac699e1188f962\" end",
]


def test_base_spans(spark):
    df = spark.createDataFrame([(i, t, "c") for i, t in enumerate(TEXTS)] + [(None, TEXTS[0], "c"), (0, TEXTS[0], "c")], "doc_id long, text string, found string")
    rows = pii.detect(df).collect()
    assert len(rows) == len(TEXTS) + 2
    for r in rows:
        want = base_spans(TEXTS[r.doc_id or 0] or "")
        assert [(s.start, s.rank, s.end, s.kind) for s in r.spans if s.rank < 4] == want
    assert pii.detect(df.where("false")).collect() == []


def test_query_digest_and_secrets(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in pii.query(spark, sf).collect():
        want = base_spans(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, _, b, k in want).encode()).hexdigest()
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(sum(s[1] == k for s in want) for k in range(4))


def test_redaction(spark, odd_wide):
    rows = [(k, f"mail user{k}@mail.example.com and 10.0.0.{k} end é", "en") for k in range(20)] + [(99, None, None), (98, "clean words only", "en")]
    out = pii.redact(spark.createDataFrame(rows, "doc_id long, text string, found string")).collect()
    got = {r.doc_id: r.text for r in out}
    assert got[3] == "mail [EMAIL] and [IP] end é" and got[99] is None and got[98] == "clean words only" and {r.found for r in out} == {"en", None}
    assert pii.redact(odd_wide).columns == odd_wide.columns


def test_boosting_learns_and_calibrates():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 5, size=(200, 3))
    truth = (x[:, 0] > 2) & (x[:, 1] != 1)
    model = boosting.fit(x, truth * 9.0 + 1, ~truth * 9.0 + 1)
    score = model.margin(x)
    assert (score[truth].min() > score[~truth].max()) and boosting.fit(x[:0], np.array([]), np.array([])).margin(x[:2]).tolist() == [0, 0]
    t = boosting.threshold(score, truth * 9.0 + 1, ~truth * 9.0 + 1, 0.85)
    assert score[~truth].max() < t <= score[truth].min() and boosting.threshold(score[:0], score[:0], score[:0], 0.9) == math.inf


def test_licences(spark, sf):
    rows = [
        (1, "words\nLicensed under the Apache License, Version 2.0.", "Apache-2.0"), (2, "Released under the MIT License.", "MIT"), (3, "x. All rights reserved. y", "Proprietary"), (4, "licensed under something else.", None), (5, None, None), (6, "", None),
        (7, "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:\nRedistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.", "BSD-2-Clause"),
        (8, "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.\nRedistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:", None),
        (None, "Licensed under CC BY-NC 4.0.", "CC-BY-NC-4.0"),
    ]
    got = license_scan.scan(spark.createDataFrame(rows, "doc_id long, text string, licenses string")).collect()
    assert {r.doc_id: r.license for r in got} == {d: x for d, _, x in rows}
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    want = Counter(con.sql(f"SELECT doc_id, license, licenses, sentence_ids, n_sentences FROM ({license_scan.ORACLE_SQL})").fetchall())
    assert Counter((r.doc_id, r.license, r.licenses, r.sentence_ids, r.n_sentences) for r in license_scan.query(spark, sf).collect()) == want


def test_licences_in_wrapped_standard_texts(spark):
    texts = {
        "Apache-2.0": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at',
        "MIT": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction. The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.',
        "GPL-3.0-or-later": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
        "BSD-2-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
        "Proprietary": "Copyright 2020 Someone. All rights reserved.",
    }
    rows = [(f"{name} {width} {lead}", textwrap.fill(t, width, initial_indent=lead, subsequent_indent=lead)) for name, t in texts.items() for width in (30, 72, 1000) for lead in ("", " * ", "# ")]
    got = license_scan.scan(spark.createDataFrame(rows, "doc_id string, text string")).collect()
    assert [(r.doc_id, r.license) for r in got if r.license != r.doc_id.split(" ")[0]] == []
    known = license_scan.EVERY_SENTENCE
    own = license_scan.scan(spark.createDataFrame(list(known.items()), "doc_id string, text string")).collect()
    assert {r.doc_id: r.sentence_ids for r in own} == {name: name for name in known}


def test_language_model_base_and_gain(spark):
    sf = "/root/testdata/sf0.01"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    seen = Counter()
    for d, t in texts.items():
        if zlib.crc32(str(d).encode()) % 7 != 2:
            seen.update([*t.encode().lower().split(), b""])
    n, v = sum(seen.values()), len(seen)
    rows = lm_scoring.query(spark, sf).collect()
    for r in rows:
        words = [*texts[r.doc_id].encode().lower().split(), b""]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(words), sum(seen[w] > 0 for w in words), n)
        assert r.base_score == pytest.approx(sum(math.log10((seen[w] + 1) / (n + v + 1)) for w in words))
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 7 == 2)
    held = [r for r in rows if r.held_out]
    assert sum(r.score - r.base_score for r in held) >= 0.1 * sum(r.n_tokens for r in held)


def test_scores_do_not_depend_on_partitions(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    one, some, many = ({r.doc_id: r.score for r in lm_scoring.score_corpus(docs.repartition(n)).collect()} for n in (1, 8, 40))
    assert all(one[d] == pytest.approx(some[d], rel=1e-6) == pytest.approx(many[d], rel=1e-6) for d in one)


def test_rounds_raise_the_likelihood_of_held_out_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    learning, held = docs.where(~lm_scoring.held_out()), docs.where(lm_scoring.held_out())
    table = lm_scoring.cut(lm_scoring.counts(learning))
    shared = spark.sparkContext.broadcast(lm_scoring.Vocabulary.gather(table))
    total = []
    for rounds in (0, 1, 2):
        model = spark.sparkContext.broadcast(lm_scoring.train(learning, shared, rounds))
        total.append(lm_scoring.score(held, shared, model, table).agg(F.sum("score")).first()[0])
    assert total[0] < total[1] and total[0] < total[2]


def test_rounds_learn_from_every_training_document(spark, monkeypatch):
    """Documents of any hash class move the scales, and all take part."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").where("pmod(xxhash64(text), 8) != 0")
    shared = spark.sparkContext.broadcast(lm_scoring.Vocabulary.gather(lm_scoring.cut(lm_scoring.counts(docs))))
    slopes, taken = lm_scoring.slopes, []
    monkeypatch.setattr(lm_scoring, "slopes", lambda rows, *x: taken.append(rows.count()) or slopes(rows, *x))
    assert not np.allclose(lm_scoring.train(docs, shared, 0), lm_scoring.train(docs, shared, 1))
    assert taken == [docs.count()]


def test_a_round_moves_every_weight_by_its_own_numbers(spark, odd_rows):
    docs = spark.createDataFrame([(x[0], x[1]) for x in odd_rows], "doc_id long, text string").repartition(3)
    shared = spark.sparkContext.broadcast(lm_scoring.Vocabulary.gather(lm_scoring.cut(lm_scoring.counts(docs))))
    voc, reader = shared.value, lm_scoring.Reader(shared.value)
    before, after = (lm_scoring.train(docs, shared, n) for n in (0, 1))
    seen, expected = np.zeros(before.shape), np.zeros(before.shape)
    for _, text, *_ in odd_rows:
        last = [0, 0]
        for x in [*reader.read((text or "").encode().lower().split()).tolist(), reader.end]:
            rows = reader.features(np.array([last[1] * voc.table + last[0]]))
            assert rows[0, :2].tolist() == [last[1], last[0] + voc.table]
            seen[rows[0], voc.classes[x]] += 1
            expected[rows[0]] += lm_scoring.Workspace().probabilities(before, voc.bias, rows)[0]
            last = [last[1], voc.values[x]]
    assert np.allclose(after - before, lm_scoring.STEP * np.log((seen + lm_scoring.HOLD) / (expected + lm_scoring.HOLD)), atol=1e-4)
    assert np.count_nonzero(after != before) == np.count_nonzero(expected) > 10_000


def test_language_model_odd_rows(odd, odd_wide, odd_rows, nothing):
    plain, wide = ({(r.doc_id, r.n_tokens, r.n_known) for r in lm_scoring.score_corpus(df).collect()} for df in (odd, odd_wide))
    assert plain == wide and {t for _, t, _ in plain} == {len((x[1] or "").encode().split()) + 1 for x in odd_rows}
    assert lm_scoring.score_corpus(nothing).collect() == []


def test_model_is_a_distribution():
    rng = np.random.default_rng(1)
    table = lm_scoring.TABLES[0]
    w = rng.normal(size=(lm_scoring.KINDS * table, lm_scoring.CLASSES)).astype(np.float32)
    rows = rng.integers(0, table, size=(50, lm_scoring.KINDS)) + np.arange(lm_scoring.KINDS) * table
    p = lm_scoring.Workspace().probabilities(w, np.zeros(lm_scoring.CLASSES, np.float32), rows)
    assert np.allclose(p.sum(axis=1), 1, atol=1e-5)


def test_further_kinds_are_added_and_plain_text_is_left(spark):
    rows = [(1, "my ssn 123-45-6789 ok"), (2, "call (212) 555-0000 now"), (3, "jane.doe (at) mail (dot) org"), (4, "DE89 3704 0044 0532 0130 00 iban"), (5, 'key = "04dbebab91ab85687d33eeaaf9ac699e1188f962"'), (6, "plain words"), (7, "in 1999, 12 of 2500 votes")]
    got = {r.doc_id: [s.kind for s in r.spans] for r in pii.detect(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: ["social"], 2: ["national_phone"], 3: ["written_email"], 4: ["iban"], 5: ["secret"], 6: [], 7: []}


def test_full_licence_texts_tags_and_own_sentences(spark, odd_wide, nothing):
    gnu = "This {what} is free software{mark} you can redistribute it and/or modify it under the terms of the GNU {kind}General Public License as published by the Free Software Foundation{sep} either version {v} of the License, or (at your option) any later version."
    grant = 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so'
    bsd = 'Copyright (c) 2020, Someone. All rights reserved.\n\nRedistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:\n\n1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.\n2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.\n'
    texts = {
        "LGPL-2.1-or-later": gnu.format(what="library", mark=";", kind="Lesser ", sep=";", v="2.1"), "AGPL-3.0-or-later": gnu.format(what="program", mark=":", kind="Affero ", sep=",", v="3"),
        "GPL-2.0-or-later": gnu.format(what="program", mark=";", kind="", sep=";", v="2"), "MIT": "MIT License\n\nCopyright (c) 2020 Someone\n\n" + grant + ", subject to the following conditions:\n\nThe above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
        "BSD-2-Clause": bsd, "BSD-3-Clause": bsd + "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
        "Unlicense": "This is free and unencumbered software released into the public domain.", "EPL-2.0": "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0/",
        "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
        "Zlib": "This software is provided 'as-is', without any express or implied warranty. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:",
    }
    texts |= {n: f"SPDX-License-Identifier: {n}" for n in ("BSL-1.0", "GPL-2.0-only", "MPL-2.0", "LGPL-3.0-only")}
    wrap = lambda t, width, lead: "\n".join(textwrap.fill(x, width, initial_indent=lead, subsequent_indent=lead, break_long_words=False) for x in t.split("\n"))
    rows = [(f"{name} {width} {lead}", wrap(t, width, lead)) for name, t in texts.items() for width in (40, 72, 5000) for lead in ("", " * ", "// ")]
    got = license_scan.scan(spark.createDataFrame(rows, "doc_id string, text string")).collect()
    assert [(r.doc_id, r.license) for r in got if r.license != r.doc_id.split(" ")[0]] == []
    own = license_scan.scan(spark.createDataFrame([(1, "x\nUse it, as you like!")], "doc_id long, text string"), {"mine": "use it as you like"}, (("Mine", ("mine",)),))
    assert own.first().license == "Mine"
    assert license_scan.scan(odd_wide.withColumns({n: F.lit("c") for n in ("license", "licenses", "_ids", "_all")})).count() == odd_wide.count() and license_scan.scan(nothing).collect() == []


def test_model_overrules_check_digits_both_ways(spark):
    rows = [
        (1, "pay 4111 1111 1111 1111 123 now", ["number:4:23"]), (2, "card 4111 1111 1111 1111 12/26", ["number:5:24"]), (3, "2024-05-06 4111 1111 1111 1111", ["number:11:30"]), (4, "7 4111-1111-1111-1111", ["number:2:21"]),
        (5, "my visa card 4111 1111 1111 1112 ok", ["number:13:32"]), (6, "order 4111 1111 1111 1111 22", []), (7, "sum 3627072101032238 x", []), (8, "commit 04dbebab91ab85687d33eeaaf9ac699e1188f962", []),
        (9, "iban DE88 3704 0044 0532 0130 00", ["iban:5:32"]), (10, "serial DE89 3704 0044 0532 0130 00", []), (11, "we looked (at) them. Then", []), (12, "part no. 900-12-0000", []),
    ]
    found = pii.detect(spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")).select("doc_id", pii.joined(F.col("spans")).alias("s")).collect()
    assert {r.doc_id: r.s for r in found} == {d: ",".join(s) for d, _, s in rows}


def test_planted_spans_are_found_and_look_alikes_left(spark):
    selector = pii.learn(spark)
    assert all(np.isfinite(x) for x in selector.least.values())
    for kind, (precision, recall) in pii.accuracy(spark, selector).items():
        assert precision >= 0.9 and recall >= 0.9, (kind, precision, recall)


def test_personal_data_in_long_and_odd_texts(spark, odd_wide, nothing):
    from pyspark.sql import types as T

    rows = [(1, "11 " * 10_000), (2, "1234567890" * 30_000), (3, "12.34.56.78 " * 10_000), (4, " " * 1_000_000), (5, "a" * 1_000_000), (6, "4111 1111 1111 1111 " * 2_000), (7, "mail a@b.co " * 10_000)]
    got = {r.doc_id: r.n for r in pii.detect(spark.createDataFrame(rows, "doc_id long, text string")).select("doc_id", F.size("spans").alias("n")).collect()}
    assert got[3] == got[7] == 10_000 and got[4] == 0 and got[6] >= 2_000
    wide = odd_wide.withColumns({n: F.lit("c") for n in ("found", "_found", "spans", "kind", "start", "end")})
    assert pii.detect(wide).count() == wide.count() and pii.redact(wide).columns == wide.columns and pii.redact(nothing).collect() == []
    assert isinstance(pii.detect(wide.withColumn("doc_id", F.col("doc_id").cast("string"))).schema["doc_id"].dataType, T.StringType)
