"""License scans by sentences.

A text is normalised to words with marks between them, where a sentence, a clause or a line
ends.  A known licence sentence is found wherever its words stand from one mark to another,
whatever ends of lines and clauses lie between them, so that hard-wrapped notices and those with
signs inside a sentence are found whole.  The identifiers found, in order, are then matched
against licence rules: runs of identifiers, the most specific first.  A rule takes the
identifiers it matches, so that the sentences of a long licence do not count again for a shorter
one.  Other sentences that speak of a licence are counted apart; the end of a line does not cut
them.

Everything is one pass of built-in functions over each text; nothing is shuffled.  Texts
without any word that known sentences need are not cut at all.

Edge cases: null and empty texts have no sentences; sentences of any length are looked up
whole; repeated rows are judged alike; an empty table gives no rows; of ``docs`` only doc_id and text
are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Licence sentences as they are published, normalised (lower case, other signs as
# blanks), with our identifiers; and licences as runs of identifiers, the most specific first.
SENTENCES = {
    "licensed under the apache license version 2.0": "apache2-under",
    "licensed under the apache license version 2.0 the license": "apache2-under",
    "you may not use this file except in compliance with the license": "apache2-comply",
    "you may obtain a copy of the license at": "apache2-copy",
    "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied": "apache2-asis",
    "see the license for the specific language governing permissions and limitations under the license": "apache2-see",
    "released under the mit license": "mit-under",
    "licensed under the mit license": "mit-under",
    "this project is licensed under the mit license": "mit-under",
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions": "mit-grant",
    "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software": "mit-notice",
    "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement": "mit-warranty",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "bsd-head",
    "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer": "bsd-source",
    "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution": "bsd-binary",
    "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission": "bsd-endorse",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies": "isc-grant",
    "this work is licensed under the gnu general public license version 3": "gpl3-under",
    "licensed under the gnu general public license version 3": "gpl3-under",
    "this work is licensed under the gnu general public license version 2": "gpl2-under",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version": "gpl3-later",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version": "gpl2-later",
    "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose": "gpl-warranty",
    "see the gnu general public license for more details": "gpl-see",
    "you should have received a copy of the gnu general public license along with this program": "gpl-copy",
    "this source code form is subject to the terms of the mozilla public license v. 2.0": "mpl2-under",
    "licensed under cc by nc 4.0": "cc-by-nc4",
    "licensed under cc by 4.0": "cc-by4",
    "licensed under cc by sa 4.0": "cc-by-sa4",
    "this work is licensed under a creative commons attribution 4.0 international license": "cc-by4",
    "this work is licensed under a creative commons attribution sharealike 4.0 international license": "cc-by-sa4",
    "this work is licensed under a creative commons attribution noncommercial 4.0 international license": "cc-by-nc4",
    "this is free and unencumbered software released into the public domain": "public-domain",
    "all rights reserved": "all-rights",
}
RULES = [
    ("Apache-2.0", ("apache2-under", "apache2-comply", "apache2-copy", "apache2-asis", "apache2-see")),
    ("Apache-2.0", ("apache2-under", "apache2-comply")),
    ("Apache-2.0", ("apache2-under",)),
    ("MIT", ("mit-grant", "mit-notice", "mit-warranty")),
    ("MIT", ("mit-grant", "mit-notice")),
    ("MIT", ("mit-under",)),
    ("BSD-3-Clause", ("bsd-head", "bsd-source", "bsd-binary", "bsd-endorse")),
    ("BSD-2-Clause", ("bsd-head", "bsd-source", "bsd-binary")),
    ("ISC", ("isc-grant",)),
    ("GPL-3.0-or-later", ("gpl3-later", "gpl-warranty", "gpl-see", "gpl-copy")),
    ("GPL-2.0-or-later", ("gpl2-later", "gpl-warranty", "gpl-see", "gpl-copy")),
    ("GPL-3.0-or-later", ("gpl3-later",)),
    ("GPL-2.0-or-later", ("gpl2-later",)),
    ("GPL-3.0", ("gpl3-under",)),
    ("GPL-2.0", ("gpl2-under",)),
    ("MPL-2.0", ("mpl2-under",)),
    ("CC-BY-NC-4.0", ("cc-by-nc4",)),
    ("CC-BY-SA-4.0", ("cc-by-sa4",)),
    ("CC-BY-4.0", ("cc-by4",)),
    ("Public-Domain", ("public-domain",)),
    ("All-Rights-Reserved", ("all-rights",)),
]
#: Every known sentence holds one of these; a sentence with one of the second set that is not known is reported.
TRIGGER = "licens|copyright|warranty|permission|redistribution|free software|unencumbered|rights reserved"
SPEAKS = "licens|copyright"
#: The SQL cuts a sentence at a line's end, or at a stop that a blank or a line's end follows.
ENDS = r"\n|[!?:;] |[.!?:;]\n|[.] "
#: Sentences that published notices add to the known ones; they say nothing of their own.
SILENT = (
    "http www.apache.org licenses license 2.0",
    "https www.apache.org licenses license 2.0",
    "if not see http www.gnu.org licenses",
    "if not see https www.gnu.org licenses",
    "in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    "this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed",
    "in no event shall the copyright holder or contributors be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement of substitute goods or services loss of use data or profits or business interruption however caused and on any theory of liability whether in contract strict liability or tort including negligence or otherwise arising in any way out of the use of this software even if advised of the possibility of such damage",
)
#: Marks after normalising: | ends a sentence (a stop, or a line without a word), ~ a clause, _ a line.
MARKS = (
    (r"\n[^a-z0-9]*\n|[.!?](?=[ \n]|$)", "|"),
    (r"[:;](?=[ \n]|$)", "~"),
    (r"\n", "_"),
    (r"[^a-z0-9.|~_]+|[.]{2,}", " "),
    (r"(?<![ .~_])[ .~_]++(?=\|)|(?<=\|)[ .|~_]++", ""),
    (r"(?<![ ._])[ ._]++(?=~)|(?<=~)[ ._~]++", ""),
    (r"(?<![ .])[ .]++(?=_)|(?<=_)[ ._]++", ""),
    (r"[.](?![a-z0-9])|(?<![a-z0-9])[.]", ""),
)

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _key(sentence: str) -> str:
    """A known sentence without stops at words' ends, as it is looked up."""
    return " ".join(w.strip(".") for w in sentence.split())


def _known() -> str:
    """A regular expression for all known sentences between marks; the longest that fits is taken."""

    def one(sentence: str) -> str:
        words = sentence.split()
        return "".join(w.strip(".").replace(".", "[.]") + ("" if k + 1 == len(words) else "[ ~_|]" if w.endswith(".") else "[ ~_]") for k, w in enumerate(words))

    return "(?<=[|~_])(?:" + "|".join(one(s) for s in sorted([*SENTENCES, *SILENT], key=len, reverse=True)) + ")(?=[|~_])"


def _marked(low: Column) -> Column:
    """Words and marks, and known sentences in braces."""
    for pattern, mark in MARKS:
        low = F.regexp_replace(low, pattern, mark)
    return F.regexp_replace(F.concat(F.lit("|"), low, F.lit("|")), _known(), "{$0}")


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_known, n_unknown, sentence_ids, licenses for every row of ``docs``."""
    low = F.translate(F.coalesce(F.col("text").cast("string"), F.lit("")), _UPPER + "|~_\r\t", _LOWER + " " * 5)
    keys = {_key(s): i for s, i in [*SENTENCES.items(), *((s, "") for s in SILENT)]}
    table = F.create_map(*[F.lit(x) for pair in keys.items() for x in pair])
    parts = F.regexp_extract_all(_marked(low), F.lit(r"[{][^}]*+[}]|[^|~{}]++"), F.lit(0))
    some = docs.select("doc_id", F.when(low.rlike(TRIGGER.replace(" ", "[^a-z0-9]+")), F.filter(parts, lambda s: s.startswith("{") | s.rlike(SPEAKS))).alias("s"))
    named = some.select("doc_id", F.transform("s", lambda s: F.when(s.startswith("{"), F.try_element_at(table, F.translate(s, "~_|{}", "   "))).otherwise(F.lit("?"))).alias("ids"))
    known = F.filter("ids", lambda x: (x != "?") & (x != ""))
    out = named.select("doc_id", F.coalesce(F.size(known), F.lit(0)).cast("long").alias("n_known"), F.coalesce(F.size(F.filter("ids", lambda x: x == "?")), F.lit(0)).cast("long").alias("n_unknown"), F.coalesce(F.array_join(F.filter("ids", lambda x: x != ""), ","), F.lit("")).alias("sentence_ids"))
    # each rule leaves bars where it took identifiers, so that no later rule joins what stood apart
    left = F.concat(F.lit(","), F.regexp_replace("sentence_ids", ",", ",,"), F.lit(","))
    found = []
    for name, ids in RULES:
        run = "".join(f",{x}," for x in ids)
        found.append(F.when(F.instr(left, run) > 0, F.lit(name)))
        left = F.replace(left, F.lit(run), F.lit("|"))
    licenses = F.when(F.col("sentence_ids") == "", F.lit("")).otherwise(F.array_join(F.array_distinct(F.array_compact(F.array(*found))), ","))
    return out.select("doc_id", F.greatest("n_known", F.lit(0)).alias("n_known"), F.greatest("n_unknown", F.lit(0)).alias("n_unknown"), "sentence_ids", licenses.alias("licenses"))


def oracle() -> str:
    known = ", ".join(f"('{s}', '{i}')" for s, i in SENTENCES.items())
    left, cases = "concat(',', replace(sentence_ids, ',', ',,'), ',')", []
    steps = []
    for k, (name, ids) in enumerate(RULES):
        run = "".join(f",{x}," for x in ids)
        steps.append(f"r{k} AS (SELECT * EXCLUDE (rest), replace(rest, '{run}', '|') AS rest, CASE WHEN contains(rest, '{run}') THEN '{name}' END AS f{k} FROM {f'r{k - 1}' if k else 'seq'})")
        cases.append(f"f{k}")
    ends = ENDS.replace("\n", "\\n")
    return f"""
WITH k(s, id) AS (VALUES {known}),
d AS (SELECT doc_id, rowid AS r, translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}') AS t FROM (SELECT *, row_number() OVER () AS rowid FROM documents)),
parts AS (SELECT r, i, regexp_replace(regexp_replace(x[i], '[^a-z0-9.]+', ' ', 'g'), '^[ .]+|[ .]+$', '', 'g') AS s
          FROM (SELECT r, regexp_split_to_array(t, '{ends}') AS x FROM d WHERE regexp_matches(t, '{TRIGGER}')), unnest(range(1, len(x) + 1)) AS u(i)),
named AS (SELECT r, i, coalesce(k.id, CASE WHEN regexp_matches(parts.s, '{SPEAKS}') THEN '?' END) AS id FROM parts LEFT JOIN k USING (s)),
agg AS (SELECT r, count(*) FILTER (id <> '?') AS n_known, count(*) FILTER (id = '?') AS n_unknown, string_agg(id, ',' ORDER BY i) AS ids FROM named WHERE id IS NOT NULL GROUP BY r),
seq AS (SELECT d.doc_id, CAST(coalesce(n_known, 0) AS BIGINT) AS n_known, CAST(coalesce(n_unknown, 0) AS BIGINT) AS n_unknown,
          coalesce(ids, '') AS sentence_ids, {left.replace("sentence_ids", "coalesce(ids, '')")} AS rest FROM d LEFT JOIN agg USING (r)),
{", ".join(steps)},
names AS (SELECT *, list_filter([{", ".join(cases)}], lambda v: v IS NOT NULL) AS l FROM r{len(RULES) - 1})
SELECT doc_id, n_known, n_unknown, sentence_ids,
  array_to_string(list_filter(l, lambda v, i: list_position(l, v) = i), ',') AS licenses FROM names"""
