"""Licence recognition by sentence identifiers and ordered rules (native).

A text is cut into sentences twice: at sentence ends with line breaks as blanks
(for wrapped notices), and at line breaks as well (for notices on a line of
their own in running junk).  Each normalised sentence is looked up in a fixed
table of known licence sentences; the identifiers found, in order, are matched
against ordered rules.  A rule names a licence by a run of identifiers, longer
rules come first, and what a matched rule has covered is blanked for the rules
after it.

All is row-local: no shuffle, no explosion of sentences.  A text with none of
the cue words holds no known sentence (each known sentence has one; tested), so
cutting is skipped there without changing the result.

Defined cases: null and empty texts have no licence; repeated rows are judged
each; extra columns are ignored.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Identifier -> known sentences as they stand in notices.  A sentence that
#: the cutter takes apart ("software: you", "v. 2.0") is known by its pieces in a row.
NOTICES = {
    "apache_notice": ["Licensed under the Apache License, Version 2.0"],
    "apache_notice_the_license": ['Licensed under the Apache License, Version 2.0 (the "License");'],
    "apache_not_use": ["you may not use this file except in compliance with the License."],
    "apache_copy": ["You may obtain a copy of the License at"],
    "apache_as_is": ['Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.'],
    "apache_see": ["See the License for the specific language governing permissions and limitations under the License."],
    "mit_title": ["MIT License"],
    "mit_the_title": ["The MIT License"],
    "mit_notice": ["Released under the MIT License."],
    "mit_licensed": ["Licensed under the MIT License."],
    "mit_grant": ['Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:'],
    "mit_keep": ["The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."],
    "mit_as_is": ['THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT.'],
    "isc_grant": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."],
    "gpl3_notice": ["This work is licensed under the GNU General Public License version 3"],
    "gpl3_licensed": ["Licensed under the GNU General Public License version 3"],
    "gpl2_notice": ["Licensed under the GNU General Public License version 2"],
    "gpl_redistribute": [f"This program is free software{a} you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation{b} either version 3 of the License, or (at your option) any later version." for a in ":;" for b in ",;"],
    "gpl2_redistribute": [f"This program is free software{a} you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation{b} either version 2 of the License, or (at your option) any later version." for a in ":;" for b in ",;"],
    "gpl_hope": ["This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE."],
    "lgpl_notice": ["Licensed under the GNU Lesser General Public License version 3"],
    "lgpl3_redistribute": [f"This {w} is free software{a} you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation{b} either version 3 of the License, or (at your option) any later version." for w in ("program", "library") for a in ":;" for b in ",;"],
    "lgpl21_redistribute": [f"This library is free software{a} you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation{b} either version 2.1 of the License, or (at your option) any later version." for a in ":;" for b in ",;"],
    "lgpl_hope": ["This library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE."],
    "agpl_redistribute": [f"This program is free software{a} you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation{b} either version 3 of the License, or (at your option) any later version." for a in ":;" for b in ",;"],
    "mpl_notice": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."],
    "bsd_redistribution": ["Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"],
    "bsd_source": ["Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer."],
    "bsd_binary": ["Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."],
    "bsd_endorse": ["Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."],
    "bsd3_notice": ["Licensed under the BSD 3-Clause License"],
    "cc_by": ["Licensed under CC BY 4.0."],
    "cc_by_sa": ["Licensed under CC BY-SA 4.0."],
    "cc_by_nc": ["Licensed under CC BY-NC 4.0."],
    "cc_by_nd": ["Licensed under CC BY-ND 4.0."],
    "cc0": ["Licensed under CC0 1.0."],
    "public_domain": ["This work is released into the public domain."],
    "unlicense": ["This is free and unencumbered software released into the public domain."],
    "reserved": ["All rights reserved."],
}

#: Ordered rules, longest run first; a run is a sequence of identifiers.
RULES = [
    ("apache-2.0", ["apache_notice_the_license", "apache_not_use", "apache_copy", "apache_as_is", "apache_see"]),
    ("bsd-3-clause", ["bsd_redistribution", "bsd_source", "bsd_binary", "bsd_endorse"]),
    ("mit", ["mit_title", "mit_grant", "mit_keep", "mit_as_is"]),
    ("bsd-2-clause", ["bsd_redistribution", "bsd_source", "bsd_binary"]),
    ("mit", ["mit_grant", "mit_keep", "mit_as_is"]),
    ("gpl-3.0-or-later", ["gpl_redistribute", "gpl_hope"]),
    ("gpl-2.0-or-later", ["gpl2_redistribute", "gpl_hope"]),
    ("lgpl-3.0-or-later", ["lgpl3_redistribute", "lgpl_hope"]),
    ("lgpl-3.0-or-later", ["lgpl3_redistribute", "gpl_hope"]),
    ("lgpl-2.1-or-later", ["lgpl21_redistribute", "lgpl_hope"]),
    ("agpl-3.0-or-later", ["agpl_redistribute", "gpl_hope"]),
    ("mit", ["mit_grant", "mit_keep"]),
    ("apache-2.0", ["apache_notice_the_license", "apache_not_use"]),
    ("apache-2.0", ["apache_notice"]),
    ("apache-2.0", ["apache_notice_the_license"]),
    ("mit", ["mit_notice"]),
    ("mit", ["mit_licensed"]),
    ("mit", ["mit_the_title"]),
    ("mit", ["mit_title"]),
    ("mit", ["mit_grant"]),
    ("gpl-3.0", ["gpl3_notice"]),
    ("gpl-3.0", ["gpl3_licensed"]),
    ("gpl-3.0-or-later", ["gpl_redistribute"]),
    ("gpl-2.0", ["gpl2_notice"]),
    ("gpl-2.0-or-later", ["gpl2_redistribute"]),
    ("lgpl-3.0", ["lgpl_notice"]),
    ("lgpl-3.0-or-later", ["lgpl3_redistribute"]),
    ("lgpl-2.1-or-later", ["lgpl21_redistribute"]),
    ("agpl-3.0-or-later", ["agpl_redistribute"]),
    ("isc", ["isc_grant"]),
    ("mpl-2.0", ["mpl_notice"]),
    ("bsd-3-clause", ["bsd3_notice"]),
    ("cc-by-4.0", ["cc_by"]),
    ("cc-by-sa-4.0", ["cc_by_sa"]),
    ("cc-by-nc-4.0", ["cc_by_nc"]),
    ("cc-by-nd-4.0", ["cc_by_nd"]),
    ("cc0-1.0", ["cc0"]),
    ("unlicense", ["unlicense"]),
    ("public-domain", ["public_domain"]),
    ("all-rights-reserved", ["reserved"]),
]

#: One of these is in every known sentence, and in the raw text of every sentence that normalises to one.
CUES = ["licen", "copyright", "permission", "redistribut", "warrant", "public domain", "rights"]
#: "public domain" and "rights reserved" may be wrapped; only cues without a blank are tested on raw text.
RAW_CUES = ["licen", "copyright", "permission", "redistribut", "warrant", "domain", "rights"]

#: A cut after a sentence end before blanks; a line with no more than a comment's mark parts paragraphs.
SENTENCE_END = r"([.!?;:])[ \t\n\r]+"
BLANK_LINE = r"\n[ \t\r*#/;%-]*\n"
NOT_WORD = "[^a-z0-9]+"
#: Before and after every piece of a cut text.
MARK = "\u0001"


def pieces(text: str) -> list[str]:
    """Normalised pieces of a one-line text, cut as documents are."""
    cut = re.sub(SENTENCE_END, r"\1" + MARK, text.lower()).split(MARK)
    return [p for p in (re.sub(NOT_WORD, " ", c).strip() for c in cut) if p]


#: Identifier -> normalised sentences; identifiers of sentences of one piece, by the sentence; rows of several pieces, longest first.
SENTENCES = {k: [" ".join(pieces(t)) for t in texts] for k, texts in NOTICES.items()}
SINGLE = {pieces(t)[0]: k for k, texts in NOTICES.items() for t in texts if len(pieces(t)) == 1}
SEVERAL = sorted(((pieces(t), k) for k, texts in NOTICES.items() for t in texts if len(pieces(t)) > 1), key=lambda x: -len(x[0]))


def _ids(lowered: Column, line_ends: bool) -> Column:
    """Identifiers of the known sentences of a lower-cased text, in order."""
    cut = lowered if line_ends else F.regexp_replace(F.regexp_replace(lowered, BLANK_LINE, MARK), r"[\n\r]", " ")
    cut = F.regexp_replace(cut, SENTENCE_END if line_ends else r"([.!?;:])[ \t]+", "$1" + MARK)
    cut = F.regexp_replace(cut, r"[\n\r]", MARK) if line_ends else cut
    known = F.create_map(*[F.lit(x) for pair in (*SINGLE.items(), *((f"={k}", k) for k in dict.fromkeys(k for _, k in SEVERAL))) for x in pair])
    bare = F.filter(F.transform(F.split(cut, MARK), lambda s: F.trim(F.regexp_replace(s, NOT_WORD, " "))), lambda s: s != "")
    line = F.concat(F.lit(MARK), F.array_join(bare, MARK * 2), F.lit(MARK))
    for row, name in SEVERAL:
        line = F.replace(line, F.lit(MARK + (MARK * 2).join(row) + MARK), F.lit(f"{MARK}={name}{MARK}"))
    ids = F.transform(F.split(line, MARK), lambda s: known[s])
    return F.filter(ids, lambda x: x.isNotNull())


def _matched(ids: Column) -> Column:
    """Licences of the rules that fit, in rule order; covered identifiers are blanked."""
    left = F.concat(F.lit(","), F.array_join(ids, ",,"), F.lit(","))
    found = F.array().cast("array<string>")
    state = F.struct(left.alias("left"), found.alias("found"))
    rules = F.array(*[F.struct(F.lit(name).alias("name"), F.lit("," + ",,".join(run) + ",").alias("run")) for name, run in RULES])
    return F.aggregate(
        rules,
        state,
        lambda acc, rule: F.when(
            F.contains(acc["left"], rule["run"]),
            F.struct(F.replace(acc["left"], rule["run"], F.lit("|")).alias("left"), F.concat(acc["found"], F.array(rule["name"])).alias("found")),
        ).otherwise(acc),
    )["found"]


def scan(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, sentence_ids (both cuts, array), licenses (sorted distinct array)."""
    lowered = F.lower(F.col("text"))
    cue = F.lit(False)
    for word in RAW_CUES:
        cue = cue | F.contains(lowered, F.lit(word))
    none = F.array().cast("array<string>")
    by_sentence = F.when(cue, _ids(lowered, False)).otherwise(none)
    by_line = F.when(cue, _ids(lowered, True)).otherwise(none)
    ids = docs.select("doc_id", F.coalesce(by_sentence, none).alias("by_sentence"), F.coalesce(by_line, none).alias("by_line"))
    return ids.select(
        "doc_id",
        F.array_union("by_sentence", "by_line").alias("sentence_ids"),
        F.array_sort(F.array_union(_matched(F.col("by_sentence")), _matched(F.col("by_line")))).alias("licenses"),
    )


def op5_license_scan(spark, sf_dir):
    """Licences of every document: doc_id, n_licenses, licenses (joined by a semicolon)."""
    found = scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", F.size("licenses").cast("bigint").alias("n_licenses"), F.array_join("licenses", ";").alias("licenses"))


def _sql_pieces(text: str, line_ends: bool) -> str:
    """DuckDB list of the normalised pieces of a lower-cased text; the known sentences go through it as documents do."""
    lines = r"regexp_replace(regexp_replace({}, '\n[ \t\r*#/;%-]*\n', chr(1), 'g'), '[\n\r]', ' ', 'g')".replace("{}", text)
    cut = rf"regexp_replace({text if line_ends else lines}, '([.!?;:])[ \t\n\r]+', '\1' || chr(1), 'g')"
    cut = rf"regexp_replace({cut}, '[\n\r]', chr(1), 'g')" if line_ends else cut
    return f"list_filter(list_transform(string_split({cut}, chr(1)), lambda s: trim(regexp_replace(s, '[^a-z0-9]+', ' ', 'g'))), lambda s: s <> '')"


def oracle() -> str:
    """DuckDB SQL of op5_license_scan, from the notices and rules as they are listed.

    A document is one line of pieces; known sentences are tables joined to it by
    place, rules are tried in their order by a recursion over the identifiers.
    """
    quoted = lambda t: "'" + t.replace("'", "''") + "'"
    notices = ", ".join(f"({quoted(k)}, {quoted(t)})" for k, texts in NOTICES.items() for t in texts)
    rules = ", ".join(f"({n}, '{name}', [{', '.join(quoted(k) for k in run)}])" for n, (name, run) in enumerate(RULES, 1))
    return f"""
        WITH RECURSIVE notice(id, sentence) AS (VALUES {notices}),
        known AS (SELECT DISTINCT id, {_sql_pieces('lower(sentence)', False)} AS want FROM notice),
        rule(n, name, run) AS (VALUES {rules}),
        low AS (SELECT row_number() OVER () AS r, doc_id, coalesce(lower(text), '') AS t FROM documents),
        cut AS (SELECT r, 'a' AS how, {_sql_pieces('t', False)} AS p FROM low UNION ALL SELECT r, 'b', {_sql_pieces('t', True)} FROM low),
        placed AS (SELECT r, how, unnest(p) AS piece, generate_subscripts(p, 1) AS i, p FROM cut),
        hit AS (SELECT r, how, i, id FROM placed JOIN known ON piece = want[1] WHERE list_slice(p, i, i + len(want) - 1) = want),
        ids AS (SELECT r, how, list(id ORDER BY i) AS l FROM hit GROUP BY r, how),
        step AS (SELECT r, how, 0 AS n, ',' || array_to_string(l, ',,') || ',' AS rest, []::VARCHAR[] AS found FROM ids
                 UNION ALL
                 SELECT r, how, rule.n, replace(rest, ',' || array_to_string(run, ',,') || ',', '|'),
                        CASE WHEN contains(rest, ',' || array_to_string(run, ',,') || ',') THEN list_append(found, name) ELSE found END
                 FROM step JOIN rule ON rule.n = step.n + 1),
        named AS (SELECT r, unnest(found) AS license FROM step WHERE n = {len(RULES)}),
        listed AS (SELECT r, list(DISTINCT license ORDER BY license) AS l FROM named GROUP BY r)
        SELECT doc_id, coalesce(len(l), 0)::BIGINT AS n_licenses, coalesce(array_to_string(l, ';'), '') AS licenses FROM low LEFT JOIN listed USING (r)
    """
