"""Licence scans by sentences: known sentences get identifiers, rules match sequences of identifiers.

A text is cut after ``.``, ``;``, ``:``, ``!`` or ``?`` before white space and at lines
without letters or digits; a sentence is normalised to lower-case letters, digits and
single spaces.  A known sentence is any run of whole lines of such a piece, the
longest first: wrapped sentences, comment marks before each line and titles on
lines of their own are all met.  Each known licence sentence has one identifier (several wordings may
share it).  A rule is an ordered list of identifiers and the licence they mean;
rules are tried in order of length and then of name, and identifiers that a
match has used are not used again, so a full licence text is not reported
again as the shorter notice inside it.  Between two sentences of a match lie at most
``gap`` unknown fragments (lines or sentences, such as copyright lines) and no other known sentence.

All of it is array expressions of one row: no join, no shuffle, no Python.
A text is only cut when it holds one of the ``KEYWORDS``; every known sentence holds
one of them (checked when the module loads; with a caller's table that does not,
every text is cut), so nothing is missed by that.
The tables of sentences and rules are literals of the plan: their size is that
of the rule set and does not depend on the corpus.

Defined cases: null, empty and licence-free texts give no match; a sentence that
occurs twice counts twice; repeated rows are rows; other columns are kept, input
columns named like the results are refused; very long texts are handled whole; an
empty table gives no rows.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Wordings of public licences and notices, by identifier.
SENTENCES: dict[str, list[str]] = {
    "mit-ref": ["Released under the MIT License.", "Licensed under the MIT License.", "This project is licensed under the MIT License.", "Distributed under the MIT License."],
    "mit-title": ["The MIT License (MIT)", "MIT License"],
    "mit-grant": [
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:"
    ],
    "mit-notice": ["The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."],
    "as-is-warranty": [
        "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT."
    ],
    "apache2-ref": ["Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the \"License\");", "Released under the Apache License 2.0.", "Licensed under the Apache 2.0 License."],
    "apache2-compliance": ["you may not use this file except in compliance with the License."],
    "apache2-copy": ["You may obtain a copy of the License at"],
    "gpl3-ref": ["This work is licensed under the GNU General Public License, version 3.", "Licensed under the GNU General Public License, version 3.", "Licensed under the GNU GPL v3."],
    "gpl2-ref": ["Licensed under the GNU General Public License, version 2.", "This work is licensed under the GNU General Public License, version 2.", "Licensed under the GNU GPL v2."],
    "gpl3-later": ["either version 3 of the License, or (at your option) any later version."],
    "gpl-redistribute": ["This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."],
    "gpl-no-warranty": ["This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY;"],
    "ccbync4-ref": ["Licensed under CC BY-NC 4.0.", "This work is licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."],
    "ccby4-ref": ["Licensed under CC BY 4.0.", "This work is licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."],
    "cc0-ref": ["Released under the CC0 1.0 licence.", "Licensed under CC0 1.0."],
    "bsd-redistribution": ["Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"],
    "bsd-source": ["Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer."],
    "bsd-binary": ["Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."],
    "bsd-endorse": ["Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."],
    "isc-grant": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."],
    "mpl2-ref": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."],
    "bsd-ref": ["Released under the BSD License.", "Licensed under the BSD License."],
}

# Licences by the sentences that say them, in order.
RULES: list[tuple[str, list[str]]] = [
    ("MIT", ["mit-title", "mit-grant", "mit-notice", "as-is-warranty"]),
    ("MIT", ["mit-grant", "mit-notice", "as-is-warranty"]),
    ("MIT", ["mit-grant", "mit-notice"]),
    ("MIT", ["mit-ref"]),
    ("Apache-2.0", ["apache2-ref", "apache2-compliance", "apache2-copy"]),
    ("Apache-2.0", ["apache2-ref"]),
    ("GPL-3.0-or-later", ["gpl-redistribute", "gpl-no-warranty"]),
    ("GPL-3.0-or-later", ["gpl-redistribute"]),
    ("GPL-3.0-only", ["gpl3-ref"]),
    ("GPL-2.0-only", ["gpl2-ref"]),
    ("CC-BY-NC-4.0", ["ccbync4-ref"]),
    ("CC-BY-4.0", ["ccby4-ref"]),
    ("CC0-1.0", ["cc0-ref"]),
    ("BSD-3-Clause", ["bsd-redistribution", "bsd-source", "bsd-binary", "bsd-endorse"]),
    ("BSD-2-Clause", ["bsd-redistribution", "bsd-source", "bsd-binary"]),
    ("BSD", ["bsd-ref"]),
    ("ISC", ["isc-grant"]),
    ("MPL-2.0", ["mpl2-ref"]),
]

# Each keyword lies in one word: a phrase could be wrapped.
KEYWORDS = r"(?i)licen[sc]e|permi(?:ssion|tted)|copyright|warrant(?:y|ies)|redistribut"
#: Unknown fragments that a match may hold between two of its sentences.
GAP = 8
CUT = r"\n|(?<=[.;:!?])[ \t\r]+"
#: Cuts into pieces whose lines belong together.
PIECE = r"(?<=[.;:!?])[ \t\r\n]+|\n(?:[^\p{L}\p{N}\n]*\n)+"


def normal_sentence(sentence: str) -> str:
    """The normal form of one sentence, as the plan computes it."""
    return re.sub(r"[^a-z0-9]+", " ", sentence.lower()).strip()


def cut_sentences(text: str) -> list[str]:
    return [normal_sentence(s) for s in re.split(CUT, text)]


def _known(sentences: dict[str, list[str]]) -> dict[str, str]:
    """Normal form -> identifier; a wording that the cut divides is known by its longest part."""
    known: dict[str, str] = {}
    for name, wordings in sentences.items():
        for wording in wordings:
            parts = sorted(cut_sentences(wording), key=len, reverse=True)
            if not re.search(KEYWORDS, parts[0]):
                raise ValueError(f"{name}: no keyword in {parts[0]!r}")
            known.setdefault(parts[0], name)
    return known


KNOWN = _known(SENTENCES)


def licence_rows(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", known: dict[str, str] | None = None, rules: list[tuple[str, list[str]]] | None = None, gap: int = GAP
) -> DataFrame:
    """``docs`` with ``sentence_ids`` (identifiers in order of place) and ``licences`` (distinct, sorted)."""
    if clash := {"sentence_ids", "licences", "_hits"} & set(docs.columns):
        raise ValueError(f"the input already has columns {sorted(clash)}")
    known, rules = known or KNOWN, RULES if rules is None else rules
    keys = F.split(F.lit(",".join(known)), ",")  # normal forms have no commas
    table = F.map_from_arrays(keys, F.split(F.lit(",".join(known.values())), ","))
    most = max((len(k.split()) for k in known), default=1)  # a line has a word at least
    no_hits = F.expr("cast(array() as array<struct<id:string,at:int,end:int>>)")

    def normal(s: Column) -> Column:
        return F.trim(F.regexp_replace(F.lower(s), r"[^a-z0-9]+", " "))

    def run_at(lines: Column, at: Column) -> Column:
        """(id, n) of the longest known run of lines from place ``at``, or null."""
        longest = F.least(F.lit(most), F.size(lines) - at + 1)
        runs = F.transform(F.sequence(longest, F.lit(1), F.lit(-1)), lambda n: F.struct(F.try_element_at(table, F.array_join(F.slice(lines, at, n), " ")).alias("id"), n.alias("n")))
        first = F.element_at(lines, at)
        return F.when(F.exists(keys, lambda k: k.startswith(first)), F.get(F.filter(runs, lambda r: r["id"].isNotNull()), F.lit(0)))

    def hits_of(lines: Column, before: Column) -> Column:
        """(id, at, end) of the known runs of a piece; places count the fragments of the text."""

        def step(state: Column, at: Column) -> Column:
            def put(hit: Column) -> Column:
                one = F.struct(hit["id"].alias("id"), (before + at).alias("at"), (before + at + hit["n"]).alias("end"))
                return F.when(hit.isNull(), state).otherwise(F.struct(F.array_append(state["hits"], one).alias("hits"), (at + hit["n"]).alias("next")))

            return F.when(at < state["next"], state).otherwise(F.element_at(F.transform(F.array(run_at(lines, at)), put), 1))

        start = F.struct(no_hits.alias("hits"), F.lit(1).alias("next"))
        return F.when(F.size(lines) == 0, no_hits).otherwise(F.aggregate(F.sequence(F.lit(1), F.size(lines)), start, step, lambda state: state["hits"]))

    def with_piece(state: Column, lines: Column) -> Column:
        def put(more: Column) -> Column:
            both = F.when(F.size(more) == 0, state["hits"]).otherwise(F.concat(state["hits"], more))
            return F.struct(both.alias("hits"), (state["before"] + F.size(lines)).alias("before"))

        return F.element_at(F.transform(F.array(hits_of(lines, state["before"])), put), 1)

    pieces = F.transform(F.split(F.col(text_col), PIECE), lambda p: F.filter(F.transform(F.split(p, "\n"), normal), lambda x: x != ""))
    found = F.aggregate(pieces, F.struct(no_hits.alias("hits"), F.lit(0).alias("before")), with_piece, lambda state: state["hits"])
    may = F.col(text_col).rlike(KEYWORDS) if all(re.search(KEYWORDS, k) for k in known) else F.col(text_col).isNotNull()
    nothing = F.expr("cast(array() as array<string>)")
    # Identifiers and rules as delimited strings: "<a><b>", with "~" at a wide gap; a rule is a substring, and a match leaves "#" in its place.
    far = lambda h, i: (i > 0) & (h["at"] - F.get(F.col("_hits"), i - 1)["end"] > gap)
    chained = F.concat_ws("", F.transform(F.col("_hits"), lambda h, i: F.concat(F.when(far(h, i), "~").otherwise(""), F.lit("<"), h["id"], F.lit(">"))))
    ordered = sorted(rules, key=lambda rule: (-len(rule[1]), rule[0]))
    matched: Column = F.struct(chained.alias("rest"), nothing.alias("said"))
    steps = F.array(*[F.struct(F.lit("".join(f"<{x}>" for x in seq)).alias("seq"), F.lit(name).alias("name")) for name, seq in ordered])
    said = F.aggregate(
        steps,
        matched,
        lambda state, rule: F.when(
            F.contains(state["rest"], rule["seq"]),
            F.struct(
                F.replace(state["rest"], rule["seq"], F.lit("#")).alias("rest"),
                F.array_append(state["said"], rule["name"]).alias("said"),
            ),
        ).otherwise(state),
        lambda state: F.array_sort(F.array_distinct(state["said"])),
    )
    hits = docs.withColumn("_hits", F.coalesce(F.when(may, found).otherwise(no_hits), no_hits))
    return hits.select(
        *docs.columns, F.transform("_hits", lambda h: h["id"]).alias("sentence_ids"), F.when(F.size("_hits") > 0, said).otherwise(nothing).alias("licences")
    )


def op1_licence_sentences(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return licence_rows(docs).select(
        "doc_id", F.array_join("sentence_ids", ",").alias("sentence_ids"), F.array_join("licences", ",").alias("licences")
    )


def _oracle() -> str:
    """The same by joins: sentences against known ones, then each rule in turn.

    It cuts at every line feed, so it says the same for texts without wrapped known sentences, as in the given tables.
    """
    known = ", ".join(f"('{k}', '{v}')" for k, v in KNOWN.items())
    ordered = sorted(RULES, key=lambda rule: (-len(rule[1]), rule[0]))
    steps, last = [], "c0"
    for k, (name, seq) in enumerate(ordered, 1):
        chain = "".join(f"<{x}>" for x in seq)
        steps.append(
            f"c{k} AS (SELECT doc_id, ids, replace(rest, '{chain}', '#') AS rest, "
            f"CASE WHEN contains(rest, '{chain}') THEN list_append(said, '{name}') ELSE said END AS said FROM {last})"
        )
        last = f"c{k}"
    return rf"""
WITH known(norm, sid) AS (VALUES {known}),
cut AS (SELECT doc_id, string_split_regex(regexp_replace(text, '([.;:!?])[ \t\r]+', '\1' || chr(10), 'g'), '\n') AS parts FROM documents),
s AS (SELECT doc_id, unnest(parts) AS part, generate_subscripts(parts, 1) AS k FROM cut),
f AS (SELECT doc_id, norm, row_number() OVER (PARTITION BY doc_id ORDER BY k) AS place
      FROM (SELECT doc_id, k, trim(regexp_replace(lower(part), '[^a-z0-9]+', ' ', 'g')) AS norm FROM s) WHERE norm <> ''),
m AS (SELECT f.doc_id, f.place, known.sid, f.place - lag(f.place) OVER (PARTITION BY f.doc_id ORDER BY f.place) - 1 AS apart FROM f JOIN known USING (norm)),
g AS (SELECT doc_id, list(sid ORDER BY place) AS ids, string_agg(CASE WHEN apart > {GAP} THEN '~' ELSE '' END || '<' || sid || '>', '' ORDER BY place) AS chain FROM m GROUP BY doc_id),
c0 AS (SELECT d.doc_id, coalesce(g.ids, []) AS ids, coalesce(g.chain, '') AS rest, []::VARCHAR[] AS said
       FROM documents d LEFT JOIN g ON d.doc_id = g.doc_id),
{", ".join(steps)}
SELECT doc_id, array_to_string(ids, ',') AS sentence_ids, array_to_string(list_sort(list_distinct(said)), ',') AS licences FROM {last}
"""


ORACLE_SQL = _oracle()
