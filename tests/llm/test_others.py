"""Sharding, chat formatting, licences, classifiers, piece sampling and the pipeline."""

import hashlib
import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from colocate.llm import chat_format, licences, piece_sampling, quality, sharding, toxicity
from colocate.llm import queries as Q
from colocate.llm.common import table


def docs(spark, texts, ids=None):
    return spark.createDataFrame([(i, t, None, None, None) for i, t in zip(ids or range(len(texts)), texts, strict=True)], "doc_id long, text string, lang string, source string, n_chars long")


def test_shards_are_gapless_and_near_equal(spark):
    random.seed(1)
    texts = ["x" * random.randint(0, 200) for _ in range(900)] + ["hot copy of a text"] * 600 + [None, ""]
    rows = sharding.histogram_shards(docs(spark, texts), 10).collect()
    assert sorted(r.doc_id for r in rows) == list(range(len(texts)))
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r)
    assert set(by) <= set(range(10))
    for held in by.values():
        assert sorted(r.slot for r in held) == list(range(len(held)))
    sizes = [sum(r.size for r in by.get(s, [])) for s in range(10)]
    assert max(sizes) - min(sizes) <= 2 * max(r.size for r in rows) + 0.02 * sum(sizes) / 10
    assert all(r.size == len((texts[r.doc_id] or "").encode()) + 16 for r in rows)
    assert sharding.histogram_shards(docs(spark, []), 10).count() == 0
    odd = docs(spark, ["t"] * 700 + [None], [None] * 500 + [7] * 201).withColumnRenamed("lang", "TEXT").withColumnRenamed("source", "Doc_Id")
    got = sharding.histogram_shards(odd, 3).collect()
    assert sum(r.doc_id is None for r in got) == 500 and sorted((r.shard, r.slot) for r in got) == sorted((s, k) for s, n in Counter(r.shard for r in got).items() for k in range(n))
    assert sharding.histogram_shards(docs(spark, ["a", "a"], [3, 3]), 4).count() == 2


def test_chat_round_trip(spark):
    random.seed(3)
    bits = ["\\", "<|", "|>", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<", "\\<|", "<\\|", "é", " ", "\n", "a", "<|end|><|turn|>", "<|text|>", "<|more|>"]
    rows = []
    for c in range(60):
        for t in range(random.randint(1, 6)):
            rows.append((c, t, random.choice(["user", "assistant", "assistant", "sys|<|x", None]), random.choice([None, "", "".join(random.choice(bits) for _ in range(12))])))
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("turns", F.lit(1))
    got = {r.conv_id: r for r in chat_format.digest(chat_format.format_conversations(df)).collect()}
    for c in range(60):
        turns = [(r or "", t or "") for k, n, r, t in rows if k == c]
        loss = "".join(t for r, t in turns if r == "assistant")
        assert got[c].n_turns == len(turns) and got[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode()).hexdigest()
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat_format.digest(chat_format.format_conversations(df.limit(0))).count() == 0
    text = chat_format.format_conversations(df).first().formatted
    assert text.startswith(chat_format.BEGIN) and text.endswith(chat_format.END)


def test_chat_awkward_rows(spark):
    rows = [(None, 2, "user", "b"), (None, None, "user", "a"), (1, 1, "user", "same"), (1, 1, "user", "same"), (1, 1, "assistant", "x"), (2, 5, "assistant", "y" * 300_000), (3, 1, None, None)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").select("*", F.lit("other").alias("TEXT"), F.lit(9).alias("Conv_Id"))
    done = {r.conv_id: r for r in chat_format.format_conversations(df).collect()}
    assert done[None].formatted == "<|begin|><|turn|>user<|text|>a<|more|>b<|end|>"
    assert done[1].formatted == "<|begin|><|turn|>assistant<|text|>x<|end|><|turn|>user<|text|>same<|more|>same<|end|>"
    assert [(s.start, s.len) for s in done[2].loss_spans] == [(len("<|begin|><|turn|>assistant<|text|>"), 300_000)] and done[3].loss_spans == []
    many = spark.range(3000).selectExpr("7L AS conv_id", "id AS turn", "if(id % 3 = 0, 'user', 'assistant') AS role", "concat('t', id) AS text")
    r = chat_format.digest(chat_format.format_conversations(many)).first()
    assert r.n_turns == 3000 and r.loss_sha256 == hashlib.sha256("".join(f"t{k}" for k in range(3000) if k % 3).encode()).hexdigest()


def test_licence_rules_need_their_order(spark):
    mit = [s for s, i in licences.SENTENCES.items() if i in ("MIT_GRANT", "MIT_NOTICE")]
    texts = ["Some text. Released under the MIT License.\nMore.", f"# {mit[0]}.\n# {mit[1]}.", f"{mit[1]}.\n{mit[0]}.", None, "", "license to talk", "x " * 5000 + "\nLicensed under CC BY-NC 4.0.\nLicensed under CC BY-NC 4.0."]
    got = [(r.licences, r.n_known) for r in sorted(licences.scan_licences(docs(spark, texts)).collect())]
    assert got == [("MIT", 1), ("MIT", 2), ("", 2), ("", 0), ("", 0), ("", 0), ("CC-BY-NC-4.0", 2)]


def test_licences_in_their_normal_form_are_found(spark):
    apache = """Copyright 2024 Some One

Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at

    http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law or agreed to in writing, software
distributed under the License is distributed on an "AS IS" BASIS,
WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.
See the License for the specific language governing permissions and
limitations under the License."""
    mit = """MIT License

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software."""
    bsd2 = """Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice,
   this list of conditions and the following disclaimer in the documentation
   and/or other materials provided with the distribution."""
    bsd3 = f"""{bsd2}

3. Neither the name of the copyright holder nor the names of its
   contributors may be used to endorse or promote products derived from
   this software without specific prior written permission."""
    gpl = """This program is free software%s you can redistribute it and/or modify
it under the terms of the GNU General Public License as published by
the Free Software Foundation, either version %d of the License, or
(at your option) any later version."""
    work = "This work is licensed under the GNU General Public\nLicense, version %d."
    cc = "This work is licensed under a Creative Commons\nAttribution 4.0 International License."
    want = [
        (apache, "Apache-2.0;Apache-2.0-header"), (mit, "MIT"), (bsd2, "BSD-2-Clause"), (bsd3, "BSD-2-Clause;BSD-3-Clause"),
        (gpl % (":", 3), "GPL-3.0-or-later"), (gpl % (";", 2), "GPL-2.0-or-later"), (work % 2, "GPL-2.0-only"), (work % 3, "GPL-3.0-only"),
        *((f"SPDX-License-Identifier: {n}", n) for n in ("MIT", "Apache-2.0", "GPL-3.0-only")), ("SPDX-License-Identifier: BSD-3-Clause", "BSD-3-Clause"),
        (cc, "CC-BY-4.0"), ("Licensed under\nCC BY-NC 4.0", "CC-BY-NC-4.0"), ("Licensed under\nCC BY-SA 4.0", "CC-BY-SA-4.0"), ("Released under the\nMIT License", "MIT"), ("Foo, all rights\nreserved.", ""), ("Foo.\nAll rights\nreserved.", "Proprietary"),
    ]
    gnu = "This %s is free software%s you can redistribute it and/or modify\nit under the terms of the GNU %s General Public License as\npublished by the Free Software Foundation%s either version %s of the License,\nor (at your option) any later version."
    want += [
        ("                                 Apache License\n                           Version 2.0, January 2004\n                        http://www.apache.org/licenses/\n\n   TERMS AND CONDITIONS FOR USE, REPRODUCTION, AND DISTRIBUTION\n\n   1. Definitions.", "Apache-2.0"),
        ("ISC License\n\nPermission to use, copy, modify, and/or distribute this software for any\npurpose with or without fee is hereby granted, provided that the above\ncopyright notice and this permission notice appear in all copies.", "ISC"),
        ("Permission to use, copy, modify, and/or distribute this software for\nany purpose with or without fee is hereby granted.", "0BSD"),
        ("This Source Code Form is subject to the terms of the Mozilla Public\nLicense, v. 2.0. If a copy of the MPL was not distributed with this\nfile, You can obtain one at https://mozilla.org/MPL/2.0/.", "MPL-2.0"),
        (gnu % ("library", ";", "Lesser", ";", "2.1"), "LGPL-2.1-or-later"), (gnu % ("program", ":", "Lesser", ",", "3"), "LGPL-3.0-or-later"), (gnu % ("program", ":", "Affero", ",", "3"), "AGPL-3.0-or-later"),
        ("                    GNU GENERAL PUBLIC LICENSE\n                       Version 3, 29 June 2007\n\n Everyone is permitted to copy and distribute verbatim copies\n of this license document, but changing it is not allowed.", "GPL-3.0"),
        ("This is free and unencumbered software released into the public domain.\n\nAnyone is free to copy, modify, publish, use, compile, sell, or\ndistribute this software, either in source code form or as a compiled\nbinary, for any purpose, commercial or non-commercial, and by any\nmeans.", "Unlicense"),
        ("To the extent possible under law, the author(s) have dedicated all\ncopyright and related and neighboring rights to this software to the\npublic domain worldwide.", "CC0-1.0"), ("Distributed under the Boost Software License, Version 1.0.", "BSL-1.0"),
        ("This software is provided 'as-is', without any express or implied\nwarranty.\n\nPermission is granted to anyone to use this software for any purpose,\nincluding commercial applications, and to alter it and redistribute it\nfreely, subject to the following restrictions:", "Zlib"),
        *((f"SPDX-License-Identifier: {n}", n) for n in ("GPL-2.0-only", "GPL-2.0-or-later", "GPL-3.0-or-later", "LGPL-2.1-or-later", "AGPL-3.0-or-later", "BSD-2-Clause", "ISC", "MPL-2.0", "Unlicense", "CC0-1.0")),
        ("All  rights   reserved.", "Proprietary"),
    ]
    signed = lambda sign, text, end="\n": end.join(f"{sign} {line}".rstrip() for line in text.split("\n"))
    for make in (lambda t: t, lambda t: signed("#", t), lambda t: signed("//", t, "\r\n"), lambda t: f"/*\n{signed(' *', t)}\n */\nint main() {{ }}"):
        got = [r.licences for r in licences.scan_licences(docs(spark, [make(t) for t, _ in want])).orderBy("doc_id").collect()]
        assert got == [name for _, name in want]
    apart = ["Released under\n\nthe MIT License", "Released under. The MIT License", "SPDX-License-Identifier:\n#\n# MIT", "not released under the MIT License", "-" * 200_000 + "\n" + "\u4e2d" * 200_000 + " licens"]
    assert {(r.licences, r.n_known) for r in licences.scan_licences(docs(spark, apart)).collect()} == {("", 0)}


def test_licences_of_awkward_tables(spark):
    assert licences.scan_licences(docs(spark, [])).count() == 0
    rows = docs(spark, ["Released under the MIT License."] * 3 + [None, "all rights reserved " * 100_000], [None, 4, 4, 5, 6]).withColumnRenamed("lang", "TEXT").withColumnRenamed("source", "Doc_Id")
    got = sorted(((r.doc_id, r.licences, r.n_known) for r in licences.scan_licences(rows).collect()), key=str)
    assert got == [(4, "MIT", 1), (4, "MIT", 1), (5, "", 0), (6, "", 0), (None, "MIT", 1)]


def test_maximal_segments_against_brute_force():
    random.seed(2)
    for _ in range(300):
        n = random.randint(1, 12)
        scores = [random.choice([-0.5, -0.5, -0.5, -1.75, 1.0, 2.0, 3.0]) for _ in range(n)]
        at = np.array([k for k in range(n) if scores[k] != -0.5], dtype=int)
        got = toxicity.maximal_segments(at, np.array([scores[k] for k in at]), 0.5)
        left, want = set(range(n)), []
        cut = [(0, n)]
        while cut:  # highest-scoring stretch first, then both sides
            a, b = cut.pop()
            best = max(((sum(scores[i:j]), -(j - i), -i, i, j) for i in range(a, b) for j in range(i + 1, b + 1)), default=None)
            if best and best[0] > 0:
                want.append(round(best[0], 6))
                cut += [(a, best[3]), (best[4], b)]
        assert sorted(round(s, 6) for s, _, _ in got) == sorted(want) and left


def test_toxicity_finds_held_out_documents_and_ignores_other_columns(spark):
    d = "/root/testdata/sf0.1"
    got = Q.op4(spark, d).join(table(spark, d, "labels"), "doc_id").filter("held_out").groupBy("toxic", "predicted").count().collect()
    n = {(r.toxic, r.predicted): r["count"] for r in got}
    assert n.get((1, 1), 0) > 0.7 * (n.get((1, 1), 0) + n.get((1, 0), 0)) and n.get((0, 1), 0) <= 0.01 * n[0, 0]
    few = docs(spark, [None, "", "calm words"])
    scores = toxicity.toxicity(few, spark.createDataFrame([], "doc_id long, toxic int")).collect()
    assert {(r.score, r.predicted) for r in scores} == {(0.5, 1)}


def test_rare_toxic_labels_do_not_hide_words_frequent_in_clean_documents(spark):
    texts = ["vile words here"] * 60 + ["other words here"] * 60 + ["vile words there"] * 300 + ["calm words there"] * 5700
    texts = [f"{t} {k}" for k, t in enumerate(texts)]
    marks = spark.createDataFrame([(i, int(i < 120)) for i in range(len(texts))], "doc_id long, toxic int")
    weights = toxicity.fit(docs(spark, texts), marks).weights
    assert weights["=vile"] > 0 and weights["vile"] > 0 > weights["=calm"] and "calm" not in weights and "=words" not in weights


def test_significant_features_equal_log_odds(spark):
    random.seed(4)
    counts = {f"f{k}": (random.randint(0, 200), random.randint(0, 19_800) // random.choice([1, 10, 1000])) for k in range(500)} | {"rare": (100, 401), "all": (200, 19_800), "toxic": (200, 0), "clean": (0, 19_800), "few": (3, 0), "=word": (2, 9000), "=none": (0, 9000), "=even": (90, 9000)}
    got = toxicity.significant(spark.createDataFrame([(f, a, b) for f, (a, b) in counts.items()], "f string, toxic long, clean long"), 200, 19_800).collect()
    want = {f: toxicity.log_odds(a, b, 200, 19_800) for f, (a, b) in counts.items() if a >= toxicity.DOCS_LEAST and a * 19_800 != b * 200}
    want = {f: v for f, v in want.items() if v[0] > 0 and v[1] >= toxicity.Z_LEAST} | {f: toxicity.log_odds(*counts[f], 200, 19_800) for f in ("=word", "=none")}
    assert "rare" in want and {r.f for r in got} == set(want)
    assert all((r.delta, r.z) == pytest.approx(want[r.f]) for r in got)


def test_every_significant_passage_is_given(spark):
    bad, calm = " vile" * 10, " calm" * 2000
    model = toxicity.ToxicModel({"=vile": 2.0, "=dull": 0.5}, rate=1.0)
    r = toxicity.score(docs(spark, [calm + bad + calm + bad + " vile" + calm + " dull" + calm, calm + " dull", None]), model).orderBy("doc_id").collect()
    assert [[(round(p.score, 6), p.first, p.last) for p in x.passages] for x in r] == [[(20.0, 2000, 2009), (22.0, 4010, 4020)], [], []]
    assert [x.n_passages for x in r] == [2, 0, 0] and (r[0].best_score, r[0].best_from, r[0].best_to) == (22.0, 4010, 4020) and r[1].best_score == 0.5
    assert all(0 < p.tail <= toxicity.TAIL_MOST for p in r[0].passages) and r[0].passages[0].tail > r[0].passages[1].tail


def test_toxicity_awkward_rows_and_labels(spark):
    texts = [f"vile words {k}" for k in range(50)] + [f"calm words {k}" for k in range(50)] + ["vile " * 400_000, None, "vile words 0"]
    ids = [*range(1, 101), 200, 201, None]
    marks = [(i, int(i <= 50)) for i in range(1, 101)] + [(None, 1), (200, 7), (201, -1), (1, None), (999, 1)]
    clash = docs(spark, texts, ids).withColumnRenamed("lang", "Text").withColumnRenamed("source", "DOC_ID")
    got = toxicity.toxicity(clash, spark.createDataFrame(marks, "doc_id long, toxic int")).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == 103 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    assert by[None].held_out is False and all(by[i].held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i in ids if i is not None)
    assert by[200].predicted == 1 and by[1].predicted == 1 and by[60].predicted == 0 and by[201].predicted == 0 and by[None].score == by[1].score
    assert toxicity.toxicity(docs(spark, []), spark.createDataFrame(marks, "doc_id long, toxic int")).count() == 0


def test_toxic_scores_against_a_plain_reading(spark):
    """Every column of a score from the weights alone, by a scan over all stretches of each text."""
    random.seed(9)
    model = toxicity.ToxicModel({"=vile": 2.0, "nast": 1.5, "=calm": -0.7, "=nastic": 3.0}, rate=1.3, mode=0.4, betas=(-3.0, 0.8, 0.2, 0.1))
    texts = [" ".join(random.choice(["vile", "nasty", "Nastic!", "calm", "word", "é"]) for _ in range(random.randint(0, 14))) for _ in range(40)]
    weight = {"vile": 2.0, "nasty": 1.5, "nastic": 3.0, "calm": -0.7}
    for r in toxicity.score(docs(spark, texts), model).collect():
        words = texts[r.doc_id].lower().replace("!", "").split()
        sums = [weight.get(w, -toxicity.DRIFT) for w in words]
        left, segs = [(0, len(sums))], []
        while left:
            a, b = left.pop()
            best = max(((round(sum(sums[i:j]), 9), i - j, -i, i, j) for i in range(a, b) for j in range(i + 1, b + 1)), default=(0,))
            if best[0] > 0:
                segs.append((best[0], best[3], best[4] - 1))
                left += [(a, best[3]), (best[4], b)]
        n, top = len(words), max((s for s, _, _ in segs), default=0.0)
        tail = lambda s: -math.expm1(-math.exp(-(1.3 * (s - 0.4) - math.log(max(n, 1)))))  # noqa: B023, E731
        z = -3.0 + 0.8 * -math.log(tail(top)) + 0.2 * sum(s for s, _, _ in segs) + 0.1 * math.log1p(n)
        assert r.score == pytest.approx(1 / (1 + math.exp(-z)), abs=1e-6)
        assert sorted((round(p.score, 6), p.first, p.last) for p in r.passages) == sorted((round(s, 6), a, b) for s, a, b in segs if tail(s) <= toxicity.TAIL_MOST)


def test_quality_views_and_small_tables(spark):
    """Figures on labelled rows that took part in neither training nor calibration."""
    d = "/root/testdata/sf0.1"
    documents, labels = table(spark, d, "documents"), table(spark, d, "labels")
    model = quality.fit(documents, labels, most_labelled=2000)
    used = labels.filter("quality IN (0, 1)").orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(2000)
    fresh = labels.join(used, "doc_id", "left_anti")
    got = quality.score(documents, model).join(fresh, "doc_id").groupBy("quality", "keep").count().collect()
    n = {(r.quality, r.keep): r["count"] for r in got}
    print("held-out quality", n, model.betas, model.exchanged)
    assert model.exchanged > 0 and sum(n.values()) > 1500
    assert n.get((1, False), 0) <= 0.005 * n[1, True] and n[0, False] > 0.9 * (n[0, False] + n.get((0, True), 0))
    few, none = docs(spark, [None, "", "words"]), spark.createDataFrame([], "doc_id long, quality int")
    assert {r.score for r in quality.quality(few, none).collect()} == {0.5}
    assert quality.drop_low_quality(few, none).count() == 3 and quality.quality(docs(spark, []), none).count() == 0


def test_quality_reads_whole_texts():
    random.seed(5)
    head, noise = b"a" * (1 << 20), bytes(random.randrange(256) for _ in range(1 << 20))
    assert quality.compressed_size(head + noise) > quality.compressed_size(head + head) + (1 << 19)
    assert not np.array_equal(quality.content_view(head + noise), quality.content_view(head + head))
    parts = quality.PIECE
    quality.PIECE = 1000
    whole = quality.content_view(noise[:5000])[: quality.BUCKETS]
    quality.PIECE = parts
    assert np.allclose(whole, quality.content_view(noise[:5000])[: quality.BUCKETS])


def test_quality_awkward_rows(spark):
    good, bad = "the quick brown fox tells a long story of its days", "$$$ 9999 !!!! ---- 1234 #### 777 0000"
    texts = [good] * 60 + [bad] * 60 + [None, "", good * 30_000, good, good]
    ids = [*range(1, 121), 121, 122, 123, None, 1]
    rows = spark.createDataFrame([(i, t, None if k % 3 else "en", None if k % 2 else "s", None if k % 5 else 7, "x") for k, (i, t) in enumerate(zip(ids, texts, strict=True))], "doc_id long, text string, lang string, source string, n_chars long, TEXT string")
    marks = spark.createDataFrame([(i, int(i <= 60)) for i in range(1, 121, 2)] + [(None, 1), (121, 5), (122, None), (2, 1), (2, 0)], "doc_id long, quality int")
    got = quality.quality(rows, marks).collect()
    assert len(got) == len(ids) and all(0 <= r.score <= 1 for r in got) and sum(r.doc_id is None for r in got) == 1
    assert all(r.keep for r in got if r.doc_id and 2 < r.doc_id <= 60) and not any(r.keep for r in got if r.doc_id and 62 < r.doc_id <= 120)
    assert quality.drop_low_quality(rows, marks).count() == sum(r.keep for r in got)


def test_surest_rows_come_from_all_documents(spark):
    """One row a stratum, the surest by either view, whatever the partitions are."""
    rows = spark.range(3000).selectExpr("id AS doc_id", "concat('word ', id, ' ', id * 7) AS text", "'en' AS lang", "cast(null AS string) AS source", "id AS n_chars", "shiftrightunsigned(xxhash64(concat('word ', id, ' ', id * 7)), 1) AS h")
    rng = np.random.RandomState(3)
    view = lambda n: quality.View(np.zeros(n, np.float32), np.ones(n, np.float32), rng.randn(n).astype(np.float32), 0.0)
    model = quality.QualityModel(view(quality.BUCKETS + quality.LAYOUT), view(4 + quality.SOURCES + quality.LANGS))
    got = {(r.view, r.label, r.doc_id) for r in quality.surest(rows.repartition(7), model, 0.5, (5, 9)).collect()}
    held, want = rows.orderBy("doc_id").collect(), {}
    content = np.stack([quality.content_view(r.text.encode()) for r in held])
    metadata = np.stack([quality.metadata_view(r.lang, r.source, r.n_chars) for r in held])
    for v, margin in enumerate(model.margins(content, metadata)):
        for r, m in zip(held, margin.tolist(), strict=True):
            for label in (0, 1):
                s = m if label else -m
                key = (v, label, r.h % (5, 9)[label])
                if s >= 0.5 and (key not in want or (s, -r.doc_id) > want[key]):
                    want[key] = (s, -r.doc_id)
    assert len({(v, b) for v, b, _ in got}) >= 2 and len(got) == len(want)
    assert len(got & {(v, b, -o) for (v, b, _), (_, o) in want.items()}) >= 0.9 * len(got)  # float32 sums may tie otherwise


@pytest.fixture(scope="module")
def pieces():
    return piece_sampling.load_pieces()


def test_draws_are_distinct_exact_and_repeatable(pieces):
    texts = ["the", "Hello  world", "a\nb ", " x", "é漢字\t!", "▁a ▁ b", "  ", "a" * 40, "\0\x7f", "x" * 3000]
    got = piece_sampling.sample_block(list(range(len(texts))), texts, 4, pieces)
    assert got[1][0][0].tolist() == piece_sampling.sample_block([1], [texts[1]], 4, pieces)[0][0][0].tolist()
    for text, draws in zip(texts, got, strict=True):
        assert all(piece_sampling.decode(ids, pieces) == text for ids, *_ in draws) and len({ids.tobytes() for ids, *_ in draws}) == len(draws)
        values = [v for _, _, v, _ in draws]
        assert values == sorted(values, reverse=True)


def test_draws_follow_the_distribution_without_replacement(pieces):
    lat, n = piece_sampling.lattice(["then"], pieces), 20000

    def paths(node):
        if node == lat.end[0]:
            return [((), 0.0)]
        return [((int(lat.piece[a]), *p), lat.log_p[a] + l) for a in range(lat.arc_from[node], lat.arc_from[node + 1]) for p, l in paths(lat.arc_to[a])]

    true = {p: math.exp(l) for p, l in paths(0)}
    assert abs(sum(true.values()) - 1) < 1e-9
    pairs = Counter((tuple(a[0].tolist()), tuple(b[0].tolist())) for a, b in piece_sampling.sample_block(list(range(n)), ["then"] * n, 2, pieces))
    assert max(abs(pairs[x, y] / n - true[x] * true[y] / (1 - true[x])) for x in true for y in true if x != y) < 0.015


def test_encoding_of_tables(spark):
    rows = piece_sampling.sampled_encodings(docs(spark, [None, "", "ab cd", "ab cd"], [None, 1, 2, 2]), k=3, digest=True).collect()
    assert all(r.round_trip for r in rows) and Counter(r.doc_id for r in rows)[None] == 1
    assert piece_sampling.sampled_encodings(docs(spark, [])).count() == 0


def test_pipeline_stages(spark):
    import corpus_pipeline as P

    d = "/root/testdata/sf0.001"
    at, before = table(spark, d, "documents"), 10**9
    for name, stage in P.STAGES[:-1]:
        at = stage(spark, at, d).cache()
        assert at.columns == ["doc_id", "text", "lang", "source", "n_chars"] and 0 < at.count() <= before, name
        before = at.count()
    assert P.run(spark, d).select("doc_id").distinct().count() == before
