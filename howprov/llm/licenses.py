"""License scans: sentences of known licences, recognised one by one, then ordered rules over what was recognised.

A text is split at line ends and after . ! ? ; followed by white space; pieces are lower-cased (A-Z) and reduced to
letters and digits. A piece equal to a known sentence gets its identifier, and so do consecutive pieces that line ends alone
separate and that give a known sentence together, so that hard-wrapped and commented notices are found; where two known sentences
begin at one place, the longer one counts. A rule fires when its identifiers occur in order, with
other recognised or unrecognised sentences allowed in between. Null or empty texts have no sentences and no licence. Every row
gets one result row; rows with the same doc_id are scanned each for itself. The catalogue is a constant of this module, so its size is bounded.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import lowered, table

#: Identifier and text of known licence sentences.
SENTENCES = {
    101: "Licensed under the Apache License, Version 2.0.",
    102: 'Licensed under the Apache License, Version 2.0 (the "License")',
    103: "you may not use this file except in compliance with the License.",
    104: "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    105: 'distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.',
    106: "SPDX-License-Identifier: Apache-2.0",
    201: "Released under the MIT License.",
    202: 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:',
    203: "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    204: "SPDX-License-Identifier: MIT",
    205: "This project is licensed under the MIT License.",
    301: "This work is licensed under the GNU General Public License, version 3.",
    302: "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    303: "See the GNU General Public License for more details.",
    304: "SPDX-License-Identifier: GPL-3.0-or-later",
    401: "Licensed under CC BY-NC 4.0.",
    402: "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License.",
    403: "Licensed under CC BY 4.0.",
    404: "Licensed under CC BY-SA 4.0.",
    501: "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    502: "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
    503: "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    504: "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    601: "All rights reserved.",
}
#: Licence, class, ordered sentence identifiers.
RULES = (
    ("Apache-2.0", "permissive", (101,)),
    ("Apache-2.0", "permissive", (102, 103, 104)),
    ("Apache-2.0", "permissive", (106,)),
    ("BSD-2-Clause", "permissive", (501, 502, 503)),
    ("BSD-3-Clause", "permissive", (501, 502, 503, 504)),
    ("CC-BY-4.0", "permissive", (403,)),
    ("CC-BY-NC-4.0", "noncommercial", (401,)),
    ("CC-BY-NC-4.0", "noncommercial", (402,)),
    ("CC-BY-SA-4.0", "copyleft", (404,)),
    ("GPL-3.0", "copyleft", (301,)),
    ("GPL-3.0", "copyleft", (302, 303)),
    ("GPL-3.0", "copyleft", (304,)),
    ("MIT", "permissive", (201,)),
    ("MIT", "permissive", (202, 203)),
    ("MIT", "permissive", (204,)),
    ("MIT", "permissive", (205,)),
)
#: A rule that the longer one includes.
INCLUDED = {"BSD-2-Clause": "BSD-3-Clause"}
CLASS_ORDER = ("noncommercial", "copyleft", "permissive")
SPLIT = r"[.!?;]+[\x20\x09-\x0D]+|\n+"


def normal(sentence: str) -> str:
    return re.sub(r"[^a-z0-9]+", " ", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in sentence)).strip(" ")


def sentence_pieces(texts: dict[int, str] = SENTENCES) -> dict[str, int]:
    """Known normalised sentences. A known text that the splitter itself would cut is refused."""
    out = {}
    for ident, text in texts.items():
        pieces = [p for p in (normal(x) for x in re.split(SPLIT, text)) if p]
        if len(pieces) != 1:
            raise ValueError(f"sentence {ident} is not one sentence")
        out[pieces[0]] = ident
    return out


def _marked(text: Column) -> Column:
    """The lower-cased words of the text, with S for a sentence's end and L for line ends alone in place of the blank."""
    ended = F.regexp_replace(F.regexp_replace(lowered(text), r"[.!?;]+[\x20\x09-\x0D]+", "S"), r"\n+", "L")
    spaced = F.regexp_replace(ended, "[^a-z0-9SL]+", " ")
    return F.btrim(F.regexp_replace(F.regexp_replace(spaced, " *+L[ L]*+", "L"), "[ L]*+S[ SL]*+", "S"))


def known_pattern() -> str:
    """Matches a known sentence in marked text from one mark to another; the longer of two is tried first."""
    return "(?<![^SL])(?:" + "|".join(k.replace(" ", "[ L]") for k in sorted(sentence_pieces(), key=len, reverse=True)) + ")(?![^SL])"


def rule_pattern(ids: tuple[int, ...]) -> str:
    """Matches text such as |101|103|, the recognised identifiers in order."""
    return r"\|" + r"\|(?:[0-9]+\|)*".join(str(i) for i in ids) + r"\|"


def scan(docs: DataFrame, rules: tuple = RULES) -> DataFrame:
    """doc_id, n_known (long), sentence_ids, licenses (sorted, joined by commas), license_class; one row per input row.

    Stays in one pass without a shuffle: the catalogue is a literal, recognised identifiers are gathered within the row.
    """
    known = F.create_map(*[F.lit(x) for pair in sentence_pieces().items() for x in pair])
    hits = F.regexp_extract_all(_marked(F.coalesce("text", F.lit(""))), F.lit(known_pattern()), F.lit(0))
    rows = docs.select("doc_id", F.transform(hits, lambda s: known[F.translate(s, "L", " ")]).alias("ids"))
    rows = rows.select("doc_id", F.size("ids").cast("long").alias("n_known"), F.when(F.size("ids") > 0, F.concat(F.lit("|"), F.array_join(F.col("ids").cast("array<string>"), "|"), F.lit("|"))).otherwise("").alias("sentence_ids"))
    found = F.array(*[F.when(F.col("sentence_ids").rlike(rule_pattern(ids)), F.lit(name)) for name, _, ids in rules])
    rows = rows.withColumn("f", F.array_sort(F.array_distinct(F.array_compact(found))))
    for short, longer in INCLUDED.items():
        rows = rows.withColumn("f", F.when(F.array_contains("f", longer), F.array_remove("f", short)).otherwise(F.col("f")))
    kind = F.lit("none")
    for c in reversed(CLASS_ORDER):
        kind = F.when(F.arrays_overlap("f", F.array(*[F.lit(x) for x in sorted({n for n, k, _ in rules if k == c})])), F.lit(c)).otherwise(kind)
    return rows.select("doc_id", "n_known", "sentence_ids", F.array_join("f", ",").alias("licenses"), kind.alias("license_class"))


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))


def _op5_sql() -> str:
    known = ", ".join(f"('{k}', {v})" for k, v in sentence_pieces().items())
    rules = ", ".join(f"('{n}', '{k}', '{rule_pattern(i)}')" for n, k, i in RULES)
    return rf"""
WITH known(sentence, ident) AS (VALUES {known}), rules(license, kind, pattern) AS (VALUES {rules}),
parts AS (SELECT doc_id, unnest(p) AS part, generate_subscripts(p, 1) AS pos
  FROM (SELECT doc_id, regexp_split_to_array(coalesce(text, ''), '[.!?;]+[\x20\x09-\x0D]+|\n+') AS p FROM documents)),
hits AS (SELECT doc_id, pos, ident FROM parts JOIN known
  ON trim(regexp_replace(translate(part, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^a-z0-9]+', ' ', 'g')) = sentence),
seen AS (SELECT doc_id, count(*) AS n, '|' || string_agg(CAST(ident AS VARCHAR), '|' ORDER BY pos) || '|' AS ids FROM hits GROUP BY doc_id),
fired AS (SELECT DISTINCT doc_id, license, kind FROM seen JOIN rules ON regexp_matches(ids, pattern)),
named AS (SELECT f.doc_id, f.license, f.kind FROM fired f WHERE NOT (license = 'BSD-2-Clause' AND EXISTS (SELECT 1 FROM fired g WHERE g.doc_id = f.doc_id AND g.license = 'BSD-3-Clause'))),
per AS (SELECT doc_id, string_agg(license, ',' ORDER BY license) AS licenses,
  CASE WHEN bool_or(kind = 'noncommercial') THEN 'noncommercial' WHEN bool_or(kind = 'copyleft') THEN 'copyleft' ELSE 'permissive' END AS kind FROM named GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(s.n, 0) AS BIGINT) AS n_known, coalesce(s.ids, '') AS sentence_ids, coalesce(p.licenses, '') AS licenses, coalesce(p.kind, 'none') AS license_class
FROM documents d LEFT JOIN seen s USING (doc_id) LEFT JOIN per p USING (doc_id)
"""


OP5_SQL = _op5_sql()
