"""Licences by sentences: texts become sequences of known sentences, and rules over sequences name licences.

A text loses the signs that start its lines (comment signs, bullets, indents) and is cut into sentences
at blank lines and at marks with white space after them; a line's end alone ends no sentence, so wrapped
texts read like unwrapped ones.  A sentence that is not known as a whole is looked up line by line.  A
tag of a licence identifier is a sentence of its own, one for each identifier in it.  Each sentence is
normalised to plain small letters with its numbers taken out as versions; known sentences have an
identifier, others are left out.  Rules are tried in order on the sequence of identifiers; a rule that
matches a run of it names a licence and uses the run up, so that a long rule comes before those that it
contains.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import table, text_or_empty

_GNU = {"GPL": "GNU General Public License", "LGPL": "GNU Lesser General Public License", "AGPL": "GNU Affero General Public License"}
_CC = {"CCBY": "BY", "CCBYSA": "BY-SA", "CCBYNC": "BY-NC", "CCBYND": "BY-ND"}

# Sentences of public licence texts, as they stand there (any number stands for a version).
SENTENCES = {
    "Released under the MIT License": "MITref",
    "Licensed under the MIT License": "MITref",
    "This project is licensed under the MIT License": "MITref",
    "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction": "MITgrant",
    "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions": "MITgrant",
    "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software": "MITnotice",
    "The above copyright notice and this permission notice (including the next paragraph) shall be included in all copies or substantial portions of the Software": "MITnotice",
    "The software is provided \"as is\", without warranty of any kind, express or implied": "ASIS",
    "The software is provided \"as is\", without warranty of any kind, express or implied, including but not limited to the warranties of merchantability, fitness for a particular purpose and noninfringement": "ASIS",
    "In no event shall the authors or copyright holders be liable for any claim, damages or other liability, whether in an action of contract, tort or otherwise, arising from, out of or in connection with the software or the use or other dealings in the software": "MITliable",
    "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies": "ISCgrant",
    "Permission to use, copy, modify, and distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies": "ISCgrant",
    "The software is provided \"as is\" and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness": "ISCasis",
    "In no event shall the author be liable for any special, direct, indirect, or consequential damages or any damages whatsoever resulting from loss of use, data or profits, whether in an action of contract, negligence or other tortious action, arising out of or in connection with the use or performance of this software": "ISCliable",
    "Licensed under the Apache License, Version 2.0": "APref",
    "Licensed under the Apache License, Version 2.0 (the \"License\")": "APref",
    "you may not use this file except in compliance with the License": "APcomply",
    "You may obtain a copy of the License at": "APcopy",
    "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied": "APasis",
    "See the License for the specific language governing permissions and limitations under the License": "APsee",
    "This program is free software": "FREE",
    "This library is free software": "FREE",
    "either version 2 of the License, or (at your option) any later version": "LATER",
    "version 2 of the License": "ONLY",
    "This program is distributed in the hope that it will be useful, but without any warranty": "HOPE",
    "This library is distributed in the hope that it will be useful, but without any warranty": "HOPE",
    "without even the implied warranty of merchantability or fitness for a particular purpose": "EVEN",
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met": "BSDuse",
    "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer": "BSDsrc",
    "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution": "BSDbin",
    "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission": "BSDname",
    "This software is provided by the copyright holders and contributors \"as is\"": "BSDasis",
    "This software is provided by the copyright holders and contributors \"as is\" and any express or implied warranties, including, but not limited to, the implied warranties of merchantability and fitness for a particular purpose are disclaimed": "BSDasis",
    "In no event shall the copyright holder or contributors be liable for any direct, indirect, incidental, special, exemplary, or consequential damages (including, but not limited to, procurement of substitute goods or services": "BSDliable",
    "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0": "MPLref",
    "This Source Code Form is subject to the terms of the Mozilla Public License, v": "MPLref",
    "If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/": "MPLcopy",
    "If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/": "MPLcopy",
    "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at": "EPLref",
    "This program and the accompanying materials are made available under the terms of the Eclipse Public License v2.0 which accompanies this distribution, and is available at": "EPLref",
    "This is free and unencumbered software released into the public domain": "UNfree",
    "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means": "UNany",
    "In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain": "UNlaw",
    "To the extent possible under law, the author(s) have dedicated all copyright and related and neighboring rights to this software to the public domain worldwide": "CC0",
    "This work is marked with CC0 1.0": "CC0",
    "This work is licensed under the GNU General Public License version 3": "GPLref",
}
for _id, _name in _GNU.items():
    SENTENCES |= {
        f"you can redistribute it and/or modify it under the terms of the {_name} as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version": f"{_id}terms+",
        f"you can redistribute it and/or modify it under the terms of the {_name} as published by the Free Software Foundation": f"{_id}terms",
        f"you can redistribute it and/or modify it under the terms of the {_name} version 2 as published by the Free Software Foundation": f"{_id}only",
        f"you can redistribute it and/or modify it under the terms of the {_name}, version 2, as published by the Free Software Foundation": f"{_id}only",
        f"See the {_name} for more details": f"{_id}see",
        f"You should have received a copy of the {_name} along with this program": f"{_id}copy",
        f"You should have received a copy of the {_name} along with this library": f"{_id}copy",
    }
for _id, _name in _CC.items():
    SENTENCES |= {f"Licensed under CC {_name} 4.0": _id}
# Public short identifiers of licences, as tags name them.
TAGS = {
    "MIT": "MITref", "ISC": "ISCref", "Apache-2.0": "APref", "BSD-2-Clause": "BSD2ref", "BSD-3-Clause": "BSD3ref", "MPL-2.0": "MPLref", "EPL-2.0": "EPLref",
    "Unlicense": "UNref", "CC0-1.0": "CC0", "CC-BY-4.0": "CCBY", "CC-BY-SA-4.0": "CCBYSA", "CC-BY-NC-4.0": "CCBYNC", "CC-BY-ND-4.0": "CCBYND",
    **{f"{g}-3.0{end}": f"{g}{to}" for g in _GNU for end, to in (("", "ref"), ("-only", "ref"), ("-or-later", "tag+"))},
}


def _gnu_rules(g: str) -> list[tuple[tuple[str, ...], str]]:
    tail = ("HOPE", "EVEN", f"{g}see")
    heads = [((f"{g}terms+",), f"{g}-or-later"), ((f"{g}terms", "LATER"), f"{g}-or-later"), ((f"{g}only",), g), ((f"{g}terms", "ONLY"), g)]
    full = [(("FREE", *run, *tail, *more), name) for more in ((f"{g}copy",), ()) for run, name in heads]
    short = [((*free, *run), name) for free in (("FREE",), ()) for run, name in heads]
    return full + short + [((f"{g}tag+",), f"{g}-or-later"), ((f"{g}ref",), g)]


# Rules in the order in which they are tried.
RULES = [
    (("BSDuse", "BSDsrc", "BSDbin", "BSDname", "BSDasis", "BSDliable"), "BSD-3-Clause"),
    (("BSDuse", "BSDsrc", "BSDbin", "BSDname", "BSDasis"), "BSD-3-Clause"),
    (("BSDuse", "BSDsrc", "BSDbin", "BSDasis", "BSDliable"), "BSD-2-Clause"),
    (("BSDuse", "BSDsrc", "BSDbin", "BSDasis"), "BSD-2-Clause"),
    (("MITgrant", "MITnotice", "ASIS", "MITliable"), "MIT"),
    (("MITgrant", "MITnotice", "ASIS"), "MIT"),
    (("UNfree", "UNany", "UNlaw", "ASIS", "MITliable"), "Unlicense"),
    (("UNfree", "UNany", "UNlaw"), "Unlicense"),
    (("ISCgrant", "ISCasis", "ISCliable"), "ISC"),
    (("ISCgrant", "ISCasis"), "ISC"),
    (("APref", "APcomply", "APcopy", "APasis", "APsee"), "Apache"),
    *(r for g in _GNU for r in _gnu_rules(g)),
    (("MPLref", "MPLcopy"), "MPL"),
    (("MPLref",), "MPL"),
    (("EPLref",), "EPL"),
    (("APref",), "Apache"),
    (("MITref",), "MIT"),
    (("ISCref",), "ISC"),
    (("BSD2ref",), "BSD-2-Clause"),
    (("BSD3ref",), "BSD-3-Clause"),
    (("UNref",), "Unlicense"),
    (("UNfree",), "Unlicense"),
    (("CC0",), "CC0"),
    (("CCBYNC",), "CC-BY-NC"),
    (("CCBYSA",), "CC-BY-SA"),
    (("CCBYND",), "CC-BY-ND"),
    (("CCBY",), "CC-BY"),
]
_VERSION = "[0-9]+([.][0-9]+)*"
_EDGE = "(?m)^[^\\p{L}\\p{N}\\n]+"
_TAG = "SPDX-License-Identifier:?[ \\t]*([^\\n]*)"
_BREAK = "([.!?;:])[\"')\\]]*\\s+|\\n\\s*\\n\\s*"
_JOINT = " (or|and|with) "
#: One of these stands in the plain form of every known sentence.
_KNOWN_HINT = "licen|software|cc[^a-z0-9]+by|cc0|redistribut|permission|warrant|domain|mpl|materials|damages|spdx"


def _plain_twin(sentence: str) -> str:
    kept = re.sub("[^A-Za-z0-9.-]+", " ", sentence).lower()
    return re.sub(_VERSION, "#", re.sub("[-. ]+$", "", kept).strip(" "))


def known_forms() -> dict[str, str]:
    """Plain form, with # for numbers -> identifier."""
    out = {_plain_twin(s): i for s, i in SENTENCES.items()} | {f"spdx {_plain_twin(t)}": i for t, i in TAGS.items()}
    assert all(re.search(_KNOWN_HINT, form.replace("#", "0")) for form in out), "a known sentence without a hint"
    return out


def sentences(text: Column) -> Column:
    """array<string>: what lies between marks, blank lines and tags; line ends within a sentence stay."""
    bare = F.regexp_replace(F.regexp_replace(text, _EDGE, ""), _TAG, "\n\nSPDX-License-Identifier $1\n\n")
    return F.split(F.regexp_replace(bare, _BREAK, "$1\u0001"), "\u0001")


def plain(sentence: Column) -> Column:
    """Small letters, digits, dots and hyphens; everything else is one space; no dot or hyphen at the end."""
    kept = F.lower(F.regexp_replace(sentence, "[^A-Za-z0-9.-]+", " "))
    return F.btrim(F.regexp_replace(kept, "[-. ]+$", ""), F.lit(" "))


def licences(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_sentences, known, versions, licences, unmatched) of every document.

    known: identifiers in order; versions: the first number of each known sentence that has one; licences:
    names in the order of the rules, each once; unmatched: known sentences that no rule used.  Null texts
    have one empty sentence; ids may be null or repeat; other columns are ignored; an empty table gives
    an empty result.  Narrow: one pass of built-in functions; the tables of sentences and rules are
    constants of the plan.
    """
    known = F.create_map(*(F.lit(x) for kv in known_forms().items() for x in kv))
    base = docs.select(F.col(id_col).alias("id"), sentences(text_or_empty(text_col)).alias("s"))

    def hit(form: Column) -> Column:
        return F.struct(F.element_at(known, F.regexp_replace(form, _VERSION, "#")).alias("id"), F.regexp_extract(form, _VERSION, 0).alias("version"))

    def hits(sentence: Column) -> Column:
        """The whole sentence if it is known, otherwise those of its lines that are."""
        tags = F.transform(F.split(F.substring(plain(sentence), 25, 1 << 30), _JOINT), lambda t: hit(F.concat(F.lit("spdx "), t)))
        lines = F.transform(F.split(sentence, "\n"), lambda s: hit(plain(s)))
        whole = hit(plain(sentence))
        return F.when(plain(sentence).startswith("spdx-license-identifier "), tags).when(whole["id"].isNotNull(), F.array(whole)).otherwise(lines)

    hinted = F.filter("s", lambda x: F.lower(x).rlike(_KNOWN_HINT))
    found = F.filter(F.flatten(F.transform(hinted, hits)), lambda h: h["id"].isNotNull())
    rows = base.select("id", F.size("s").cast("long").alias("n_sentences"), found.alias("h"))
    rows = rows.select(
        "id", "n_sentences",
        F.array_join(F.transform("h", lambda h: h["id"]), ",").alias("known"),
        F.array_join(F.filter(F.transform("h", lambda h: h["version"]), lambda v: v != ""), ",").alias("versions"),
    )
    rows = rows.withColumn("left", F.concat(F.lit(","), F.replace("known", F.lit(","), F.lit(",,")), F.lit(",")))

    # Few texts know any sentence: the rules are worked through for those alone.
    def use(state: Column, rule: Column) -> Column:
        run = rule["run"]
        met = F.contains(state["left"], run)
        return F.when(
            met, F.struct(F.replace(state["left"], run, F.lit(";")).alias("left"), F.concat(state["names"], F.array(rule["name"])).alias("names"))
        ).otherwise(state)

    rules = F.array(*(F.struct(F.lit("".join(f",{i}," for i in run)).alias("run"), F.lit(name).alias("name")) for run, name in RULES))
    start = F.struct(F.col("left").alias("left"), F.array().cast("array<string>").alias("names"))
    rows = rows.withColumn("end", F.when(F.col("known") == "", start).otherwise(F.aggregate(rules, start, use)))
    return rows.select(
        F.col("id").alias(id_col), "n_sentences", "known", "versions", F.array_join(F.array_distinct("end.names"), ",").alias("licences"),
        F.when(F.col("known") == "", 0).otherwise(F.size(F.filter(F.split("end.left", "[,;]"), lambda x: x != ""))).cast("long").alias("unmatched"),
    )


def sql() -> str:
    """The same over the table documents, for DuckDB."""
    known = ", ".join(f"('{s}', '{i}')" for s, i in known_forms().items())
    quoted = lambda s: s.replace("'", "''")
    plain_sql = lambda x: f"trim(regexp_replace(lower(regexp_replace({x}, '[^A-Za-z0-9.-]+', ' ', 'g')), '[-. ]+$', ''), ' ')"
    form = lambda x: f"regexp_replace({x}, '{_VERSION}', '#', 'g')"
    ctes, prev, hits = [], "r", []
    for n, (run, name) in enumerate(RULES):
        pattern = "".join(f",{i}," for i in run)
        ctes.append(f"r{n} AS (SELECT * EXCLUDE (rest), contains(rest, '{pattern}') AS h{n}, replace(rest, '{pattern}', ';') AS rest FROM {prev})")
        prev = f"r{n}"
        hits.append(f"CASE WHEN h{n} THEN '{name}' END")
    ordered = f"list_filter([{', '.join(hits)}], lambda x: x IS NOT NULL)"
    unique = f"list_filter({ordered}, lambda x, i: list_position({ordered}, x) = i)"
    return f"""
WITH known_sentences(form, id) AS (VALUES {known}),
b0 AS (SELECT doc_id, regexp_replace(regexp_replace(coalesce(text, ''), '{_EDGE}', '', 'g'), '{_TAG}', chr(10) || chr(10) || 'SPDX-License-Identifier \\1' || chr(10) || chr(10), 'g') AS t FROM documents),
s AS (SELECT doc_id, string_split(regexp_replace(t, '{quoted(_BREAK)}', '\\1' || chr(1), 'g'), chr(1)) AS parts FROM b0),
p AS (SELECT doc_id, unnest(parts) AS part, generate_subscripts(parts, 1) AS pos FROM s),
w AS (SELECT doc_id, pos, part, {plain_sql('part')} AS whole FROM p WHERE regexp_matches(lower(part), '{_KNOWN_HINT}')),
k AS (SELECT w.*, ks.id FROM w LEFT JOIN known_sentences ks ON {form('w.whole')} = ks.form),
f AS (
SELECT doc_id, pos, 1 AS sub, whole AS plain FROM k WHERE NOT starts_with(whole, 'spdx-license-identifier ') AND id IS NOT NULL
UNION ALL SELECT doc_id, pos, sub, 'spdx ' || tag FROM (SELECT doc_id, pos, unnest(tags) AS tag, generate_subscripts(tags, 1) AS sub FROM (SELECT *, string_split_regex(substr(whole, 25), '{_JOINT}') AS tags FROM k WHERE starts_with(whole, 'spdx-license-identifier ')))
UNION ALL SELECT doc_id, pos, sub, {plain_sql('line')} FROM (SELECT doc_id, pos, unnest(lines) AS line, generate_subscripts(lines, 1) AS sub FROM (SELECT *, string_split(part, chr(10)) AS lines FROM k WHERE NOT starts_with(whole, 'spdx-license-identifier ') AND id IS NULL))),
m AS (SELECT f.doc_id, f.pos, f.sub, ks.id, regexp_extract(f.plain, '{_VERSION}', 0) AS version FROM f JOIN known_sentences ks ON {form('f.plain')} = ks.form),
g AS (SELECT doc_id, string_agg(id, ',' ORDER BY pos, sub) AS known, coalesce(string_agg(version, ',' ORDER BY pos, sub) FILTER (WHERE version <> ''), '') AS versions FROM m GROUP BY doc_id),
b AS (SELECT s.doc_id, CAST(len(s.parts) AS BIGINT) AS n_sentences, coalesce(g.known, '') AS known, coalesce(g.versions, '') AS versions FROM s LEFT JOIN g USING (doc_id)),
r AS (SELECT *, ',' || replace(known, ',', ',,') || ',' AS rest FROM b),
{', '.join(ctes)}
SELECT doc_id, n_sentences, known, versions, array_to_string({unique}, ',') AS licences,
CAST(CASE WHEN known = '' THEN 0 ELSE len(list_filter(regexp_split_to_array(rest, '[,;]'), lambda x: x <> '')) END AS BIGINT) AS unmatched FROM {prev}"""


def op8_license_rules(spark, sf_dir: str) -> DataFrame:
    return licences(table(spark, sf_dir, "documents"))
