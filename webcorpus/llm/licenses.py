"""Licence scan by sentence rules, in DataFrame functions only.

A text is cut into sentences at line ends and after ``. ! ? ;`` before white space; each is lower-cased, and everything but
letters a-z and digits becomes one space. Sentences of known licence texts map to identifiers; a document's identifiers
in order are its sequence (other sentences leave no identifier), and a rule holds where its identifiers follow each other
in that sequence. Sentences that are wrapped over lines count as well: without comment marks, the lines of a paragraph (up to a
blank line, a colon before a capital, or a list start) are joined and cut anew. In a sentence that isn't known as a whole, the
sentences of one-sentence rules count where they stand between its words, so a notice needs no full stop around it. A licence is
found if any of its rules holds.

Nothing is shuffled: the known sentences are literals of the plan. Defined cases: null or empty text has no sentences and no
licences; repeated rows are scanned each for itself; an empty table gives an empty result.
"""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Public licence texts and notices, by licence and rule; each rule is its sentences in order.
RULES: dict[str, dict[str, str]] = {
    "MIT": {
        "mit_text": """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.""",
        "mit_notice": "Released under the MIT License.",
        "mit_licensed": "Licensed under the MIT License.",
    },
    "BSD-2-Clause": {
        "bsd2_text": """Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.""",
    },
    "BSD-3-Clause": {
        "bsd3_text": """Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.
Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.""",
        "bsd_notice": "Released under the BSD License.",
    },
    "Apache-2.0": {
        "apache_header": """Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at""",
        "apache_notice": "Licensed under the Apache License, Version 2.0.",
        "apache_released": "Released under the Apache License, Version 2.0.",
    },
    "GPL-3.0": {
        "gpl3_header": """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.
This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY;
without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.""",
        "gpl3_notice": "This work is licensed under the GNU General Public License, version 3.",
        "gpl3_licensed": "Licensed under the GNU General Public License, version 3.",
    },
    "GPL-2.0": {
        "gpl2_header": """This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.""",
        "gpl2_only": """This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License version 2 as published by the Free Software Foundation.""",
        "gpl2_notice": "Licensed under the GNU General Public License, version 2.",
    },
    "LGPL-2.1": {
        "lgpl21_header": """This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.""",
        "lgpl21_notice": "Licensed under the GNU Lesser General Public License, version 2.1.",
    },
    "LGPL-3.0": {
        "lgpl3_header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "lgpl3_notice": "Licensed under the GNU Lesser General Public License, version 3.",
    },
    "AGPL-3.0": {
        "agpl3_header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "agpl3_notice": "Licensed under the GNU Affero General Public License, version 3.",
    },
    "EPL-2.0": {
        "epl2_header": "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0/",
        "epl2_accompanies": "This program and the accompanying materials are made available under the terms of the Eclipse Public License v2.0 which accompanies this distribution, and is available at https://www.eclipse.org/legal/epl-v20.html",
        "epl2_notice": "Licensed under the Eclipse Public License 2.0.",
    },
    "BSL-1.0": {"bsl_notice": "Distributed under the Boost Software License, Version 1.0."},
    "Zlib": {
        "zlib_text": """This software is provided 'as-is', without any express or implied warranty.
In no event will the authors be held liable for any damages arising from the use of this software.
Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:""",
    },
    "MPL-2.0": {
        "mpl_header": """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.
If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.""",
    },
    "ISC": {"isc_text": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."},
    "Unlicense": {"unlicense_text": "This is free and unencumbered software released into the public domain."},
    "CC-BY-4.0": {"cc_by_notice": "Licensed under CC BY 4.0.", "cc_by_work": "This work is licensed under a Creative Commons Attribution 4.0 International License."},
    "CC-BY-SA-4.0": {"cc_by_sa_notice": "Licensed under CC BY-SA 4.0.", "cc_by_sa_work": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."},
    "CC-BY-NC-4.0": {"cc_by_nc_notice": "Licensed under CC BY-NC 4.0.", "cc_by_nc_work": "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."},
    "CC0-1.0": {"cc0_notice": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."},
    "reserved": {"reserved_notice": "All rights reserved."},
}
for _licence, _rules in RULES.items():
    if _licence != "reserved":
        _rules[f"{_licence.lower()}_tag"] = f"SPDX-License-Identifier: {_licence}"


# Marks of comments at the starts of lines; ends of paragraphs (blank lines, a colon before a capital, list starts); list starts.
COMMENT = r"(?m)^[ \t]*(?://+!?|/\*+|\*+/?|#+|;+|--+|>+|%+|<!--)(?=\s|$)"
PARAGRAPH = r"\n(?:[ \t\r]*\n)+|(?<=:)[ \t\r]*\n(?=[ \t]*[A-Z])|\n(?=[ \t]*(?:[-\u2022\u00b7]|\(?[0-9]{1,2}[.)]|\(?(?:[a-z]|[ivx]{1,4})\))[ \t])"
LIST_START = r"^[ \t]*(?:[-\u2022\u00b7]|\(?[0-9]{1,2}[.)]|\(?(?:[a-z]|[ivx]{1,4})\))[ \t]+"


def normalised_sentences(text: str) -> list[str]:
    """The Python twin of the plan's cutting, for building the tables and for tests."""
    import re

    lines = re.sub(r"([.!?;])[ \t\r\n]+", r"\1\n", text.lower())
    return [s for s in (x.strip(" ") for x in re.sub(r"[^a-z0-9\n]+", " ", lines).split("\n")) if s]


def sentence_table(rules: dict[str, dict[str, str]] = RULES) -> dict[str, str]:
    """Known sentence -> identifier, numbered in order of first appearance."""
    known: dict[str, str] = {}
    for by_rule in rules.values():
        for text in by_rule.values():
            for s in normalised_sentences(text):
                known.setdefault(s, f"s{len(known) + 1}")
    return known


def rule_table(rules: dict[str, dict[str, str]] = RULES) -> list[tuple[str, str, str]]:
    """(licence, rule, identifier sequence between commas)."""
    known = sentence_table(rules)
    return [(lic, rule, "," + ",".join(known[s] for s in normalised_sentences(text)) + ",") for lic, by_rule in rules.items() for rule, text in by_rule.items()]


def lone_sentences(rules: dict[str, dict[str, str]] = RULES) -> list[str]:
    """The sentences that are a rule by themselves, longer ones first."""
    alone = {x[0] for x in (normalised_sentences(text) for by_rule in rules.values() for text in by_rule.values()) if len(x) == 1}
    return sorted(alone, key=lambda x: (-len(x), x))


def notices(rules: dict[str, dict[str, str]] = RULES) -> str:
    """An expression of the sentences that are a rule by themselves."""
    return r"\b(" + "|".join(lone_sentences(rules)) + r")\b"


def anchors(rules: dict[str, dict[str, str]] = RULES) -> list[str]:
    """A few words such that each lone sentence holds one of them: a sentence without any of them holds no notice."""
    left, out = lone_sentences(rules), []
    while left:
        words = {w for s in left for w in s.split()}
        out.append(max(words, key=lambda w: (sum(w in s for s in left) * (len(w) >= 7), len(w), w)))
        left = [s for s in left if out[-1] not in s]
    return out


def scan_licenses(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", rules: dict[str, dict[str, str]] = RULES) -> DataFrame:
    """Rows (id, n_sentences, sentence_ids, rules, licenses): counts of known sentences, and comma-joined names.

    ``sentence_ids`` is in text order; ``rules`` and ``licenses`` hold each name once, sorted.
    """
    known, alone = sentence_table(rules), notices(rules)
    text = F.regexp_replace(F.coalesce(df[text_col].cast("string"), F.lit("")), COMMENT, "")
    paragraphs = F.split(F.regexp_replace(text, PARAGRAPH, "\x1e"), "\x1e")

    def sentences(piece):
        lowered = F.regexp_replace(F.lower(piece), r"([.!?;])[ \t\r\n]+", "$1\n")
        lines = F.transform(F.split(F.regexp_replace(lowered, r"[^a-z0-9\n]+", " "), "\n"), lambda s: F.trim(s))
        within = lambda s: F.when(reduce(or_, [F.contains(s, F.lit(w)) for w in anchors(rules)]), F.regexp_extract_all(s, F.lit(alone), F.lit(1))).otherwise(F.array().cast("array<string>"))
        return F.flatten(F.transform(lines, lambda s: F.when(s.isin(list(known)), F.array(s)).otherwise(within(s))))

    joined = lambda p: F.regexp_replace(F.regexp_replace(p, LIST_START, ""), r"\s*\n\s*", " ")
    found = F.transform(paragraphs, lambda p: F.struct(sentences(p).alias("lines"), F.when(F.contains(p, F.lit("\n")) | p.rlike(LIST_START), sentences(joined(p))).otherwise(F.array().cast("array<string>")).alias("joined")))
    # a paragraph's lines count as they are unless joining them gives a sentence that no line holds
    more = lambda x: F.exists(x["joined"], lambda s: ~F.array_contains(x["lines"], s))
    both = lambda x: F.concat(F.filter(x["lines"], lambda s: ~F.array_contains(x["joined"], s)), x["joined"])
    hits = F.flatten(F.transform(found, lambda x: F.when(more(x), both(x)).otherwise(x["lines"])))
    numbers = F.create_map(*[F.lit(x) for pair in known.items() for x in pair])
    table = F.array(*[F.struct(F.lit(lic).alias("licence"), F.lit(rule).alias("rule"), F.lit(seq).alias("seq")) for lic, rule, seq in rule_table(rules)])
    scanned = df.select(df[id_col].alias(id_col), hits.alias("_hits"))
    scanned = scanned.select(id_col, F.transform("_hits", lambda s: F.element_at(numbers, s)).alias("_ids"))
    scanned = scanned.select(id_col, F.size("_ids").cast("long").alias("n_sentences"), F.array_join("_ids", ",").alias("sentence_ids"))
    held = F.when(F.col("n_sentences") > 0, F.filter(table, lambda r: F.contains(F.concat(F.lit(","), F.col("sentence_ids"), F.lit(",")), r["seq"])))
    scanned = scanned.withColumn("_held", held)
    names = lambda field: F.coalesce(F.array_join(F.array_sort(F.array_distinct(F.transform("_held", lambda r: r[field]))), ","), F.lit(""))
    return scanned.select(id_col, "n_sentences", "sentence_ids", names("rule").alias("rules"), names("licence").alias("licenses"))


def oracle(rules: dict[str, dict[str, str]] = RULES) -> str:
    """The same answer in DuckDB's SQL."""
    q = lambda s: "'" + s.replace("'", "''") + "'"
    known = ", ".join(f"({q(s)}, {q(i)})" for s, i in sentence_table(rules).items())
    rows = ", ".join(f"({q(a)}, {q(b)}, {q(c)})" for a, b, c in rule_table(rules))
    return f"""
WITH known(sentence, sid) AS (VALUES {known}),
rules(licence, rule, seq) AS (VALUES {rows}),
cut AS (SELECT doc_id, string_split(regexp_replace(regexp_replace(lower(coalesce(text, '')), '([.!?;])[ \\t\\r\\n]+', '\\1' || chr(10), 'g'), '[^a-z0-9\\n]+', ' ', 'g'), chr(10)) AS lines FROM documents),
sentences AS (SELECT doc_id, generate_subscripts(lines, 1) AS pos, trim(unnest(lines), ' ') AS sentence FROM cut),
whole AS (SELECT doc_id, pos, 0 AS k, sid FROM sentences JOIN known USING (sentence)),
inner_lists AS (SELECT doc_id, pos, regexp_extract_all(sentence, {q(notices(rules))}, 1) AS parts FROM sentences WHERE sentence NOT IN (SELECT sentence FROM known) AND regexp_matches(sentence, {q(notices(rules))})),
inside AS (SELECT doc_id, pos, generate_subscripts(parts, 1) AS k, unnest(parts) AS sentence FROM inner_lists),
found AS (SELECT doc_id, count(*) AS n, string_agg(sid, ',' ORDER BY pos, k) AS ids FROM (FROM whole UNION ALL SELECT doc_id, pos, k, sid FROM inside JOIN known USING (sentence)) GROUP BY doc_id),
held AS (SELECT doc_id, licence, rule FROM found JOIN rules ON contains(',' || ids || ',', seq)),
named AS (SELECT doc_id, string_agg(DISTINCT rule, ',' ORDER BY rule) AS rules, string_agg(DISTINCT licence, ',' ORDER BY licence) AS licenses FROM held GROUP BY doc_id)
SELECT d.doc_id, coalesce(f.n, 0)::BIGINT AS n_sentences, coalesce(f.ids, '') AS sentence_ids, coalesce(h.rules, '') AS rules, coalesce(h.licenses, '') AS licenses
FROM documents d LEFT JOIN found f USING (doc_id) LEFT JOIN named h USING (doc_id)
"""
