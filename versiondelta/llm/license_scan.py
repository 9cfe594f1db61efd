"""Licence scan by sentence rules (operator 10), native expressions only.

A text becomes words (runs of ASCII letters and digits, lower-cased, ``https`` as ``http``) with one border or space
between two of them: a sentence ends at ``.``, ``!`` or ``?`` before white space or the end (not after the abbreviation ``v``), a paragraph at a blank line (also one that
holds only marks such as a comment's star), and a line feed, ``;`` or ``:`` before white space is a soft border. A known licence sentence
is found where it starts and ends at a border; within it soft borders are white space, so that notices
wrapped over lines, with comment marks before each, and clauses set off by semicolons are found, and a web address may stand in a
paragraph of its own. Of several that start at one place the longest is taken.

The identifiers found and the ends of sentences and paragraphs, in text order, form a sequence in which the ordered
rules are matched: leftmost first, the rule of more sentences first, without overlap; between two sentences of a rule at most ``GAP`` ends may
lie, so hits far apart are not one notice. All work is inside a row: nothing is shuffled.

Edge cases: null or empty text has no sentence; repeated sentences and rows are kept; an empty
table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# Notices of public licences, sentence by sentence, in the normal form above.
SENTENCES: dict[str, str] = {
    "apache-short": "licensed under the apache license version 2 0",
    "apache-1": "licensed under the apache license version 2 0 the license",
    "apache-2": "you may not use this file except in compliance with the license",
    "apache-3": "you may obtain a copy of the license at http www apache org licenses license 2 0",
    "apache-4": "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied",
    "apache-5": "see the license for the specific language governing permissions and limitations under the license",
    "apache-spdx": "spdx license identifier apache 2 0",
    "mit-short": "released under the mit license",
    "mit-short-2": "licensed under the mit license",
    "mit-1": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions",
    "mit-2": "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    "mit-3": "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement",
    "mit-4": "in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    "mit-spdx": "spdx license identifier mit",
    "gpl3-short": "this work is licensed under the gnu general public license version 3",
    "gpl-1": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "gpl2-1": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version",
    "gpl-2": "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose",
    "gpl-3": "see the gnu general public license for more details",
    "gpl-4": "you should have received a copy of the gnu general public license along with this program",
    "gpl-5": "if not see http www gnu org licenses",
    "gpl3-spdx": "spdx license identifier gpl 3 0 or later",
    "gpl2-spdx": "spdx license identifier gpl 2 0 or later",
    "lgpl-1": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation",
    "lgpl21-1": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version",
    "lgpl3-1": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "lgpl-2": "this library is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose",
    "lgpl-3": "see the gnu lesser general public license for more details",
    "agpl-1": "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "agpl-3": "see the gnu affero general public license for more details",
    "agpl-short": "licensed under the gnu affero general public license version 3",
    "bsd-1": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "bsd-2": "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
    "bsd-3": "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    "bsd-4": "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission",
    "bsd-5": "this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed",
    "bsd-6": "in no event shall the copyright holder or contributors be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement of substitute goods or services loss of use data or profits or business interruption however caused and on any theory of liability whether in contract strict liability or tort including negligence or otherwise arising in any way out of the use of this software even if advised of the possibility of such damage",
    "mpl-2": "if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0",
    "mpl-1": "this source code form is subject to the terms of the mozilla public license v 2 0",
    "isc-1": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "isc-2": "the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness",
    "isc-3": "in no event shall the author be liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence or other tortious action arising out of or in connection with the use or performance of this software",
    "unlicense-2": "anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means",
    "unlicense-1": "this is free and unencumbered software released into the public domain",
    "cc0-short": "this work is dedicated to the public domain under cc0 1 0",
    "cc-by": "licensed under cc by 4 0",
    "cc-by-sa": "licensed under cc by sa 4 0",
    "cc-by-nc": "licensed under cc by nc 4 0",
    "cc-by-nd": "licensed under cc by nd 4 0",
    "cc-by-nc-sa": "licensed under cc by nc sa 4 0",
    "cc-by-nc-nd": "licensed under cc by nc nd 4 0",
    "cc-by-long": "this work is licensed under a creative commons attribution 4 0 international license",
    "cc-by-sa-long": "this work is licensed under a creative commons attribution sharealike 4 0 international license",
}

# Ordered rules, each a licence and the sentences that state it.
RULES: tuple[tuple[str, tuple[str, ...]], ...] = (
    ("Apache-2.0", ("apache-1", "apache-2", "apache-3", "apache-4", "apache-5")),
    ("Apache-2.0", ("apache-1", "apache-2")),
    ("Apache-2.0", ("apache-short",)),
    ("Apache-2.0", ("apache-spdx",)),
    ("MIT", ("mit-short", "mit-1", "mit-2", "mit-3", "mit-4")),
    ("MIT", ("mit-1", "mit-2", "mit-3", "mit-4")),
    ("MIT", ("mit-short", "mit-1", "mit-2", "mit-3")),
    ("MIT", ("mit-1", "mit-2", "mit-3")),
    ("MIT", ("mit-1", "mit-2")),
    ("MIT", ("mit-short",)),
    ("MIT", ("mit-short-2",)),
    ("MIT", ("mit-spdx",)),
    ("GPL-3.0-or-later", ("gpl-1", "gpl-2", "gpl-3", "gpl-4", "gpl-5")),
    ("GPL-3.0-or-later", ("gpl-1", "gpl-2", "gpl-3", "gpl-4")),
    ("GPL-3.0-or-later", ("gpl-1", "gpl-2", "gpl-3")),
    ("GPL-3.0-or-later", ("gpl-1",)),
    ("GPL-2.0-or-later", ("gpl2-1", "gpl-2", "gpl-3", "gpl-4")),
    ("GPL-2.0-or-later", ("gpl2-1", "gpl-2", "gpl-3")),
    ("GPL-2.0-or-later", ("gpl2-1",)),
    ("GPL-3.0-only", ("gpl3-short",)),
    ("GPL-3.0-or-later", ("gpl3-spdx",)),
    ("GPL-2.0-or-later", ("gpl2-spdx",)),
    ("LGPL-2.1-or-later", ("lgpl21-1", "lgpl-2", "lgpl-3")),
    ("LGPL-2.1-or-later", ("lgpl21-1",)),
    ("LGPL-3.0-or-later", ("lgpl3-1", "lgpl-2", "lgpl-3")),
    ("LGPL-3.0-or-later", ("lgpl3-1",)),
    ("LGPL", ("lgpl-1",)),
    ("AGPL-3.0-or-later", ("agpl-1", "gpl-2", "agpl-3")),
    ("AGPL-3.0-or-later", ("agpl-1",)),
    ("AGPL-3.0-only", ("agpl-short",)),
    ("BSD-3-Clause", ("bsd-1", "bsd-2", "bsd-3", "bsd-4", "bsd-5", "bsd-6")),
    ("BSD-2-Clause", ("bsd-1", "bsd-2", "bsd-3", "bsd-5", "bsd-6")),
    ("BSD-3-Clause", ("bsd-1", "bsd-2", "bsd-3", "bsd-4")),
    ("BSD-2-Clause", ("bsd-1", "bsd-2", "bsd-3")),
    ("MPL-2.0", ("mpl-1", "mpl-2")),
    ("MPL-2.0", ("mpl-1",)),
    ("ISC", ("isc-1", "isc-2", "isc-3")),
    ("ISC", ("isc-1", "isc-2")),
    ("ISC", ("isc-1",)),
    ("Unlicense", ("unlicense-1", "unlicense-2")),
    ("Unlicense", ("unlicense-1",)),
    ("CC0-1.0", ("cc0-short",)),
    ("CC-BY-4.0", ("cc-by",)),
    ("CC-BY-SA-4.0", ("cc-by-sa",)),
    ("CC-BY-NC-4.0", ("cc-by-nc",)),
    ("CC-BY-ND-4.0", ("cc-by-nd",)),
    ("CC-BY-NC-SA-4.0", ("cc-by-nc-sa",)),
    ("CC-BY-NC-ND-4.0", ("cc-by-nc-nd",)),
    ("CC-BY-4.0", ("cc-by-long",)),
    ("CC-BY-SA-4.0", ("cc-by-sa-long",)),
)

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Borders, as capitals, which no lower-cased text has: B ends a sentence, P a paragraph, L is a soft one. Of several between two words the strongest stays.
BORDERS = (
    (r"(?<!(?<![a-z0-9])v)[.!?]+(?:[\x20\x09-\x0D]+|$)", "B"), (r"\n[^a-z0-9B]*\n", "P"), (r"\n|[;:](?:[\x20\x09-\x0D]|$)", "L"), (r"[^a-z0-9BPL]+", " "),
    (r"[ PL]*B[ BPL]*", "B"), (r"[ L]*P[ PL]*", "P"), (r" ?L[ L]*", "L"), (r"(?<![a-z0-9])https(?![a-z0-9])", "http"),
)
#: Ends of sentences and paragraphs that may lie between two sentences of one rule: its own and those of three unknown ones.
GAP = 4
#: A sentence is a letter of the private-use area and an end a dot, so that a rule is a plain pattern.
LETTER = {name: chr(0xE000 + i) for i, name in enumerate(SENTENCES)}


def _as_map(pairs: dict[str, str]) -> Column:
    return F.create_map(*[F.lit(x) for kv in pairs.items() for x in kv])


def _rules() -> tuple[str, dict[str, str]]:
    """The rules' alternation, longest first, and the licence of each rule's letters."""
    licence = {"".join(LETTER[s] for s in names): name for name, names in RULES}
    return "|".join(f"[.]{{0,{GAP}}}".join(r) for r in sorted(licence, key=lambda r: (-len(r), r))), licence


def recognised(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every document with its sentence identifiers and licences, in text order, and their number."""
    known = {text: name for name, text in SENTENCES.items()}
    text = F.translate(F.coalesce(F.col(text_col), F.lit("")), UPPER, LOWER)
    for pattern, border in BORDERS:
        text = F.regexp_replace(text, pattern, border)
    text = F.concat(F.lit("B"), F.trim(text), F.lit("B"))
    sentences = "|".join(t.replace(" http ", "[ LP]http ").replace(" ", "[ L]").replace("[[ L]LP]", "[ LP]") for t in sorted(known, key=lambda t: (-len(t), t)))
    hits = F.regexp_extract_all(text, F.lit(f"(?<=[BPL])(?:{sentences})(?=[BPL])|[BP]"), F.lit(0))
    found = F.transform(hits, lambda s: F.when(F.length(s) > 1, F.element_at(_as_map(known), F.translate(s, "LP", "  "))).otherwise("."))
    pattern, licence = _rules()
    rows = docs.select(F.col(id_col).alias("doc_id"), found.alias("all"))
    rows = rows.select("doc_id", "all", F.filter("all", lambda s: s != ".").alias("ids"))
    letters = F.when(F.size("ids") > 0, F.array_join(F.transform("all", lambda s: F.when(s == ".", s).otherwise(F.element_at(_as_map(LETTER), s))), "")).otherwise("")
    matched = F.transform(F.regexp_extract_all(letters, F.lit(pattern), F.lit(0)), lambda r: F.element_at(_as_map(licence), F.translate(r, ".", "")))
    return rows.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_sentences"),
        F.array_join("ids", ",").alias("sentence_ids"),
        F.array_join(matched, ",").alias("rule_licences"),
        F.array_join(F.array_sort(F.array_distinct(matched)), ",").alias("licences"),
    )


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return recognised(table(spark, sf_dir, "documents"))


def _sql() -> str:
    """The same rules by words and the gaps between them, without a pattern over sentences."""
    pattern, licence = _rules()
    known = ", ".join(f"('{n}', '{LETTER[n]}', string_split('{t}', ' '))" for n, t in SENTENCES.items())
    named = ", ".join(f"('{r}', '{n}')" for r, n in licence.items())
    white = r"[\x20\x09-\x0D]"
    return rf"""
WITH src AS (SELECT row_number() OVER () AS rid, doc_id, translate(coalesce(text, ''), '{UPPER}', '{LOWER}') AS text FROM documents),
known(id, letter, ws) AS (VALUES {known}),
named(rule, licence) AS (VALUES {named}),
cut AS (SELECT rid, list_transform(regexp_extract_all(text, '[a-z0-9]+'), lambda x: CASE x WHEN 'https' THEN 'http' ELSE x END) AS w, regexp_split_to_array(text, '[a-z0-9]+') AS between FROM src),
gaps AS (SELECT rid, w, list_transform(between, lambda x, i: CASE WHEN i = 1 OR i = len(between) OR regexp_matches(CASE WHEN w[i - 1] = 'v' THEN x[2:] ELSE x END, '[.!?]{white}') THEN 'B' WHEN len(x) - len(replace(x, chr(10), '')) > 1 THEN 'P'
        WHEN contains(x, chr(10)) OR regexp_matches(x, '[;:]{white}') THEN 'L' ELSE ' ' END) AS g FROM cut WHERE len(w) > 0),
place AS (SELECT rid, w, g, unnest(generate_series(1, len(w))) AS i FROM gaps),
fits AS (SELECT rid, i, i + len(ws) - 1 AS z, id, letter FROM (SELECT * FROM place WHERE g[i] <> ' ') p JOIN known ON ws[1] = w[i] AND w[i:i + len(ws) - 1] = ws AND g[i + len(ws)] <> ' '
        AND len(list_filter(generate_series(i + 1, i + len(ws) - 1), lambda j: g[j] = 'B' OR (g[j] = 'P' AND w[j] <> 'http'))) = 0),
longest AS (SELECT rid, i, max(z) AS z, arg_max(id, z) AS id, arg_max(letter, z) AS letter FROM fits GROUP BY rid, i),
hit AS (SELECT * FROM longest a WHERE NOT EXISTS (SELECT 1 FROM longest b WHERE b.rid = a.rid AND b.i < a.i AND b.z >= a.i)),
dots AS (SELECT rid, j AS i FROM (SELECT rid, g, unnest(generate_series(1, len(g))) AS j FROM gaps WHERE rid IN (SELECT rid FROM hit)) d WHERE g[j] IN ('B', 'P') AND NOT EXISTS (SELECT 1 FROM hit h WHERE h.rid = d.rid AND d.j > h.i AND d.j <= h.z)),
seq AS (SELECT rid, count(id) AS n, string_agg(id, ',' ORDER BY i) AS ids, string_agg(letter, '' ORDER BY i, k) AS letters FROM (SELECT rid, i, 2 AS k, id, letter FROM hit UNION ALL SELECT rid, i, 1, NULL, '.' FROM dots) GROUP BY rid),
pieces AS (SELECT rid, unnest(m) AS rule, generate_subscripts(m, 1) AS i FROM (SELECT rid, regexp_extract_all(letters, '{pattern}') AS m FROM seq)),
rules AS (SELECT rid, string_agg(licence, ',' ORDER BY i) AS rule_licences, array_to_string(list_sort(list_distinct(list(licence))), ',') AS licences FROM pieces JOIN named ON named.rule = replace(pieces.rule, '.', '') GROUP BY rid)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_sentences, coalesce(ids, '') AS sentence_ids, coalesce(rule_licences, '') AS rule_licences, coalesce(licences, '') AS licences
FROM src LEFT JOIN seq ON seq.rid = src.rid LEFT JOIN rules ON rules.rid = src.rid"""


QUERIES = {"op10_license_scan": op10_license_scan}
SQL = {"op10_license_scan": _sql()}
