"""Licence recognition by sentence rules (DataFrame functions only).

Every text, in lower case with everything but letters and digits made one separator, is cut into sentences; known licence
sentences are looked up among them, and the sequence of identifiers found, in text order, is
matched against ordered rules: a rule holds when its identifiers occur in that order, with other known sentences
between them allowed. Everything is row-local: one pass, no shuffle.

A sentence ends for certain at a blank (or sign-only) line and behind . ! ? before white space. At a single line break, and behind
; : before white space, it may end or go on: a known sentence is found across such places (wrapped text, with signs of a
comment before each line; ``SPDX-License-Identifier: MIT``), as long as it begins and ends where a sentence may.

Defined results: null and empty texts have no sentences; repeated sentences repeat their identifier; an empty
table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pick, text_or_empty

# Normalised sentences of public licence texts and the identifier of each.
SENTENCES = {
    "licensed under the apache license version 2 0": "APACHE2_GRANT",
    "licensed under the apache license version 2 0 the license": "APACHE2_GRANT",
    "you may not use this file except in compliance with the license": "APACHE2_COMPLY",
    "you may obtain a copy of the license at": "APACHE2_COPY",
    "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied": "APACHE2_BASIS",
    "see the license for the specific language governing permissions and limitations under the license": "APACHE2_LIMITS",
    "released under the mit license": "MIT_REF",
    "licensed under the mit license": "MIT_REF",
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions": "MIT_GRANT",
    "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software": "MIT_NOTICE",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "BSD_GRANT",
    "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer": "BSD_SOURCE",
    "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution": "BSD_BINARY",
    "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission": "BSD_NAMES",
    "this work is licensed under the gnu general public license version 3": "GPL3_GRANT",
    "this work is licensed under the gnu general public license version 2": "GPL2_GRANT",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version": "GPL3_OR_LATER",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version": "GPL2_OR_LATER",
    "licensed under cc by nc 4 0": "CC_BY_NC4_REF",
    "licensed under cc by 4 0": "CC_BY4_REF",
    "licensed under cc by sa 4 0": "CC_BY_SA4_REF",
    "this work is licensed under a creative commons attribution 4 0 international license": "CC_BY4_REF",
    "all rights reserved": "RESERVED",
    "apache license version 2 0 january 2004": "APACHE2_TITLE",
    "terms and conditions for use reproduction and distribution": "APACHE2_TERMS",
    "neither the name of the nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission": "BSD_NAMES",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies": "ISC_GRANT",
    "permission to use copy modify and distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies": "ISC_GRANT",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted": "ZERO_BSD_GRANT",
    "this source code form is subject to the terms of the mozilla public license v": "MPL_TERMS",
    "if a copy of the mpl was not distributed with this file you can obtain one at https mozilla org mpl 2 0": "MPL2_COPY",
    "if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0": "MPL2_COPY",
    "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version": "LGPL21_OR_LATER",
    "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 3 of the license or at your option any later version": "LGPL3_OR_LATER",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 3 of the license or at your option any later version": "LGPL3_OR_LATER",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version": "AGPL3_OR_LATER",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license version 2 as published by the free software foundation": "GPL2_ONLY",
    "gnu general public license version 2 june 1991": "GPL2_TITLE",
    "gnu general public license version 3 29 june 2007": "GPL3_TITLE",
    "everyone is permitted to copy and distribute verbatim copies of this license document but changing it is not allowed": "GNU_VERBATIM",
    "this is free and unencumbered software released into the public domain": "UNLICENSE_GRANT",
    "anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means": "UNLICENSE_FREE",
    "to the extent possible under law the author s have dedicated all copyright and related and neighboring rights to this software to the public domain worldwide": "CC0_GRANT",
    "this work is licensed under a creative commons attribution sharealike 4 0 international license": "CC_BY_SA4_REF",
    "this work is licensed under a creative commons attribution noncommercial 4 0 international license": "CC_BY_NC4_REF",
    "distributed under the boost software license version 1 0": "BSL1_REF",
    "this software is provided as is without any express or implied warranty": "ZLIB_BASIS",
    "permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely subject to the following restrictions": "ZLIB_GRANT",
    "spdx license identifier mit": "SPDX_MIT",
    "spdx license identifier apache 2 0": "SPDX_APACHE2",
    "spdx license identifier gpl 2 0 only": "SPDX_GPL2",
    "spdx license identifier gpl 2 0 or later": "SPDX_GPL2_LATER",
    "spdx license identifier gpl 3 0 only": "SPDX_GPL3",
    "spdx license identifier gpl 3 0 or later": "SPDX_GPL3_LATER",
    "spdx license identifier lgpl 2 1 or later": "SPDX_LGPL21_LATER",
    "spdx license identifier lgpl 3 0 or later": "SPDX_LGPL3_LATER",
    "spdx license identifier agpl 3 0 or later": "SPDX_AGPL3_LATER",
    "spdx license identifier bsd 2 clause": "SPDX_BSD2",
    "spdx license identifier bsd 3 clause": "SPDX_BSD3",
    "spdx license identifier isc": "SPDX_ISC",
    "spdx license identifier mpl 2 0": "SPDX_MPL2",
    "spdx license identifier unlicense": "SPDX_UNLICENSE",
    "spdx license identifier cc0 1 0": "SPDX_CC0",
}
# Licence, and the identifiers that must occur in this order.
RULES = (
    ("0BSD", ("ZERO_BSD_GRANT",)),
    ("AGPL-3.0-or-later", ("AGPL3_OR_LATER",)),
    ("AGPL-3.0-or-later", ("SPDX_AGPL3_LATER",)),
    ("Apache-2.0", ("APACHE2_TITLE", "APACHE2_TERMS")),
    ("Apache-2.0", ("APACHE2_GRANT",)),
    ("Apache-2.0", ("SPDX_APACHE2",)),
    ("Apache-2.0-header", ("APACHE2_GRANT", "APACHE2_COMPLY", "APACHE2_BASIS", "APACHE2_LIMITS")),
    ("BSD-2-Clause", ("BSD_GRANT", "BSD_SOURCE", "BSD_BINARY")),
    ("BSD-2-Clause", ("SPDX_BSD2",)),
    ("BSD-3-Clause", ("BSD_GRANT", "BSD_SOURCE", "BSD_BINARY", "BSD_NAMES")),
    ("BSD-3-Clause", ("SPDX_BSD3",)),
    ("BSL-1.0", ("BSL1_REF",)),
    ("CC-BY-4.0", ("CC_BY4_REF",)),
    ("CC-BY-NC-4.0", ("CC_BY_NC4_REF",)),
    ("CC-BY-SA-4.0", ("CC_BY_SA4_REF",)),
    ("CC0-1.0", ("CC0_GRANT",)),
    ("CC0-1.0", ("SPDX_CC0",)),
    ("GPL-2.0", ("GPL2_TITLE", "GNU_VERBATIM")),
    ("GPL-2.0-only", ("GPL2_GRANT",)),
    ("GPL-2.0-only", ("GPL2_ONLY",)),
    ("GPL-2.0-only", ("SPDX_GPL2",)),
    ("GPL-2.0-or-later", ("GPL2_OR_LATER",)),
    ("GPL-2.0-or-later", ("SPDX_GPL2_LATER",)),
    ("GPL-3.0", ("GPL3_TITLE", "GNU_VERBATIM")),
    ("GPL-3.0-only", ("GPL3_GRANT",)),
    ("GPL-3.0-only", ("SPDX_GPL3",)),
    ("GPL-3.0-or-later", ("GPL3_OR_LATER",)),
    ("GPL-3.0-or-later", ("SPDX_GPL3_LATER",)),
    ("ISC", ("ISC_GRANT",)),
    ("ISC", ("SPDX_ISC",)),
    ("LGPL-2.1-or-later", ("LGPL21_OR_LATER",)),
    ("LGPL-2.1-or-later", ("SPDX_LGPL21_LATER",)),
    ("LGPL-3.0-or-later", ("LGPL3_OR_LATER",)),
    ("LGPL-3.0-or-later", ("SPDX_LGPL3_LATER",)),
    ("MIT", ("MIT_REF",)),
    ("MIT", ("MIT_GRANT", "MIT_NOTICE")),
    ("MIT", ("SPDX_MIT",)),
    ("MPL-2.0", ("MPL_TERMS", "MPL2_COPY")),
    ("MPL-2.0", ("SPDX_MPL2",)),
    ("Proprietary", ("RESERVED",)),
    ("Unlicense", ("UNLICENSE_GRANT", "UNLICENSE_FREE")),
    ("Unlicense", ("SPDX_UNLICENSE",)),
    ("Zlib", ("ZLIB_BASIS", "ZLIB_GRANT")),
)
#: What stands between two words, taken whole: where a sentence must end it becomes H, where it may S, else a blank. The text is in lower case, so these are no letters of it.
GAP = "(?<![^a-z0-9HS])%s[^a-z0-9HS]++"
MUST_END = GAP % r"(?=[^a-z0-9HS]*?(?:[.!?][ \t\n\r]|(?:\r\n?+|\n)[^a-z0-9HS]*?[\n\r]))"
MAY_END = GAP % r"(?=[^a-z0-9HS]*?(?:[;:][ \t]|[\n\r]))"
#: Every known sentence has one of these within a word; a text without them has no known sentence.
ANCHORS = ("licens", "permission", "distribut", "reserved", "unencumbered", "worldwide", "warrant")
assert all(any(a in s for a in ANCHORS) for s in SENTENCES)
#: Every place where a known sentence stands, from one possible end to another; the longest at each place, and none hides the next one.
FIND = "(?<![^HS])(?=(" + "|".join(s.replace(" ", "[ S]") for s in sorted(SENTENCES, key=len, reverse=True)) + ")(?![^HS]))"


def marked_words(text: Column) -> Column:
    words = F.lower(text)
    for gap, sign in ((MUST_END, "H"), (MAY_END, "S"), (GAP % "", " ")):
        words = F.regexp_replace(words, gap, sign)
    return F.trim(words)


def _known() -> Column:
    return F.create_map(*[F.lit(x) for pair in SENTENCES.items() for x in pair])


def rule_pattern(ids: tuple[str, ...]) -> str:
    return "(^|;)" + "(;|;.*;)".join(ids) + "(;|$)"


def scan_licences(docs: DataFrame) -> DataFrame:
    """doc_id, n_known (known sentences), sentence_ids and licences, both joined by ';' (rules in the order of RULES, each licence once)."""
    text = text_or_empty(F.col("text"))
    any_anchor = F.lower(text).contains(ANCHORS[0])
    for a in ANCHORS[1:]:
        any_anchor = any_anchor | F.lower(text).contains(a)
    found = F.transform(F.regexp_extract_all(marked_words(text), F.lit(FIND), F.lit(1)), lambda s: F.element_at(_known(), F.translate(s, "S", " ")))
    ids = pick(docs, "doc_id", "text").select("doc_id", F.when(any_anchor, found).otherwise(F.array().cast("array<string>")).alias("ids"))
    joined = ids.select("doc_id", F.size("ids").cast("long").alias("n_known"), F.array_join("ids", ";").alias("sentence_ids"))
    held = [F.when(F.col("sentence_ids").rlike(rule_pattern(seq)), F.lit(name)) for name, seq in RULES]
    return joined.withColumn("licences", F.when(F.col("n_known") == 0, "").otherwise(F.array_join(F.array_distinct(F.array_compact(F.array(*held))), ";")))


def _sql_text(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


ORACLE = f"""
WITH known(sentence, id) AS (VALUES {", ".join(f"({_sql_text(s)}, {_sql_text(i)})" for s, i in SENTENCES.items())}),
rules(pos, licence, pattern) AS (VALUES {", ".join(f"({n}, {_sql_text(name)}, {_sql_text(rule_pattern(seq))})" for n, (name, seq) in enumerate(RULES))}),
s AS (SELECT doc_id, unnest(string_split_regex(regexp_replace(coalesce(text, ''), '([.!?;:])[ \\t]+', '\\1' || chr(10), 'g'), '[\\n\\r]+')) AS sentence,
      generate_subscripts(string_split_regex(regexp_replace(coalesce(text, ''), '([.!?;:])[ \\t]+', '\\1' || chr(10), 'g'), '[\\n\\r]+'), 1) AS pos FROM documents),
k AS (SELECT doc_id, pos, id FROM s JOIN known ON trim(regexp_replace(lower(s.sentence), '[^a-z0-9]+', ' ', 'g')) = known.sentence),
d AS (SELECT doc_id, count(*) AS n, string_agg(id, ';' ORDER BY pos) AS ids FROM k GROUP BY doc_id),
h AS (SELECT doc_id, licence, min(rules.pos) AS p FROM d JOIN rules ON regexp_matches(d.ids, rules.pattern) GROUP BY doc_id, licence),
l AS (SELECT doc_id, string_agg(licence, ';' ORDER BY p) AS licences FROM h GROUP BY doc_id)
SELECT documents.doc_id, coalesce(n, 0) AS n_known, coalesce(ids, '') AS sentence_ids, coalesce(licences, '') AS licences
FROM documents LEFT JOIN d USING (doc_id) LEFT JOIN l USING (doc_id)
"""
