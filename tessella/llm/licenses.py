"""Licence scans by sentence rules, in DataFrame functions only.

Texts are cut into sentences, at full stops, exclamation and question marks before space and at blank lines; a single
line break is a blank, as notices are wrapped, and colons and semicolons cut nothing. Each sentence is normalised (lower
case, every run of other signs than letters and digits one blank) and mapped to the identifiers of all known licence
sentences in it, in order of position; the sequence of identifiers of a text, in order, is then matched against ordered licence rules: a rule matches when its
identifiers occur in that order, each after the one before, and no earlier rule that matches holds its whole sequence (a
three-clause text is no two-clause one). The rule table is fixed and small, so it is part of the
plan (no join); sentences without any trigger word are dropped before they are normalised, which loses nothing because
each known sentence holds a trigger word (checked when the rules are built).

Null and empty texts have no licence. Repeated rows give repeated results. Other columns are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Identifiers and normalised texts of known licence sentences.
SENTENCES: dict[str, str] = {
    "mit-ref": "released under the mit license",
    "mit-ref-2": "licensed under the mit license",
    "mit-grant": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files",
    "mit-notice": "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    "as-is": "the software is provided as is without warranty of any kind express or implied",
    "apache2-ref": "licensed under the apache license version 2 0",
    "apache2-comply": "you may not use this file except in compliance with the license",
    "apache2-copy": "you may obtain a copy of the license at",
    "apache2-asis": "software distributed under the license is distributed on an as is basis",
    "gpl3-ref": "this work is licensed under the gnu general public license version 3",
    "gpl2-ref": "this work is licensed under the gnu general public license version 2",
    "gpl-free": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license",
    "gpl-warranty": "without even the implied warranty of merchantability or fitness for a particular purpose",
    "lgpl-ref": "licensed under the gnu lesser general public license",
    "bsd-redistribute": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "bsd-source": "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
    "bsd-endorse": "may be used to endorse or promote products derived from this software without specific prior written permission",
    "mpl2-ref": "this source code form is subject to the terms of the mozilla public license v 2 0",
    "cc-by-ref": "licensed under cc by 4 0",
    "cc-by-nc-ref": "licensed under cc by nc 4 0",
    "cc-by-sa-ref": "licensed under cc by sa 4 0",
    "cc0-ref": "licensed under cc0 1 0",
    "isc-grant": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "unlicense-free": "this is free and unencumbered software released into the public domain",
    "epl2-terms": "made available under the terms of the eclipse public license 2 0",
    "agpl3-ref": "gnu affero general public license",
    "bsl1-ref": "boost software license version 1 0",
    "zlib-grant": "permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely",
    "zlib-origin": "the origin of this software must not be misrepresented",
    "cc-by-nd-ref": "licensed under cc by nd 4 0",
    "spdx-mit": "spdx license identifier mit",
    "spdx-apache2": "spdx license identifier apache 2 0",
    "spdx-bsd3": "spdx license identifier bsd 3 clause",
    "spdx-bsd2": "spdx license identifier bsd 2 clause",
    "spdx-gpl3": "spdx license identifier gpl 3 0",
    "spdx-gpl2": "spdx license identifier gpl 2 0",
    "spdx-mpl2": "spdx license identifier mpl 2 0",
    "reserved": "all rights reserved copyright",
}


@dataclass(frozen=True)
class Rule:
    """A licence and the sentences that show it, in order; a ``last`` rule counts only where no rule before it does."""

    licence: str
    sequence: tuple[str, ...]
    last: bool = False


def _within(short: tuple[str, ...], long: tuple[str, ...]) -> bool:
    rest = iter(long)
    return all(s in rest for s in short)


def claimed(rules: tuple[Rule, ...]) -> list[list[int]]:
    """For each rule the earlier rules that, where they match, claim its sentences: those whose sequence holds its own, and
    for a last rule all."""
    return [[j for j in range(i) if r.last or (rules[j].licence != r.licence and _within(r.sequence, rules[j].sequence))] for i, r in enumerate(rules)]


#: Ordered rules; a longer rule stands before the shorter ones whose sentences it holds.
RULES: tuple[Rule, ...] = (
    Rule("MIT", ("mit-grant", "mit-notice", "as-is")),
    Rule("MIT", ("mit-ref",)),
    Rule("MIT", ("mit-ref-2",)),
    Rule("Apache-2.0", ("apache2-ref", "apache2-comply", "apache2-copy")),
    Rule("Apache-2.0", ("apache2-ref",)),
    Rule("GPL-3.0", ("gpl3-ref",)),
    Rule("GPL-2.0", ("gpl2-ref",)),
    Rule("GPL", ("gpl-free", "gpl-warranty")),
    Rule("LGPL", ("lgpl-ref",)),
    Rule("BSD-3-Clause", ("bsd-redistribute", "bsd-source", "bsd-endorse")),
    Rule("BSD-2-Clause", ("bsd-redistribute", "bsd-source")),
    Rule("MPL-2.0", ("mpl2-ref",)),
    Rule("CC-BY-4.0", ("cc-by-ref",)),
    Rule("CC-BY-NC-4.0", ("cc-by-nc-ref",)),
    Rule("CC-BY-SA-4.0", ("cc-by-sa-ref",)),
    Rule("CC0-1.0", ("cc0-ref",)),
    Rule("ISC", ("isc-grant",)),
    Rule("Unlicense", ("unlicense-free",)),
    Rule("EPL-2.0", ("epl2-terms",)),
    Rule("AGPL-3.0", ("agpl3-ref",)),
    Rule("BSL-1.0", ("bsl1-ref",)),
    Rule("Zlib", ("zlib-grant", "zlib-origin")),
    Rule("CC-BY-ND-4.0", ("cc-by-nd-ref",)),
    Rule("MIT", ("spdx-mit",)),
    Rule("Apache-2.0", ("spdx-apache2",)),
    Rule("BSD-3-Clause", ("spdx-bsd3",)),
    Rule("BSD-2-Clause", ("spdx-bsd2",)),
    Rule("GPL-3.0", ("spdx-gpl3",)),
    Rule("GPL-2.0", ("spdx-gpl2",)),
    Rule("MPL-2.0", ("spdx-mpl2",)),
    Rule("all-rights-reserved", ("reserved",), last=True),
)
#: Every known sentence holds one of these.
TRIGGERS = ("licens", "permi", "software", "redistribut", "warrant", "reserved")
#: "v. 2.0" is no end of a sentence.
SPLIT = r"(?<!\b[vV])[.!?]+[ \t\r\n]+|\n[ \t\r]*\n\s*|[.!?]+$"


def _normal(sentence: Column) -> Column:
    return F.trim(F.regexp_replace(F.lower(sentence), "[^a-z0-9]+", " "))


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", sentences: dict[str, str] | None = None, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """One row per row of ``docs``: id, sentence_ids (array, in order), licenses (sorted array of those found), n_licenses."""
    known = sentences or SENTENCES
    if bad := [k for k, v in known.items() if not any(t in v for t in TRIGGERS)]:
        raise ValueError(f"no trigger word in the sentences {bad}")
    if bad := {s for r in rules for s in r.sequence} - set(known):
        raise ValueError(f"rules name unknown sentences {sorted(bad)}")
    text = F.coalesce(F.col(text_col), F.lit(""))
    maybe = text.rlike("(?i)" + "|".join(map(re.escape, TRIGGERS)))
    hot = F.filter(F.split(text, SPLIT), lambda s: s.rlike("(?i)" + "|".join(map(re.escape, TRIGGERS))))
    normal = F.transform(hot, _normal)
    # at each place the longest known sentence, and with it those that it begins with
    texts = sorted(known.values(), key=lambda v: (-len(v), v))
    begun = {v: [k for k, x in sorted(known.items(), key=lambda x: -len(x[1])) if f"{v} ".startswith(f"{x} ")] for v in texts}
    at = F.lit("(?<![a-z0-9])(?=(" + "|".join(map(re.escape, texts)) + ")(?![a-z0-9]))")
    ids = F.create_map(*[x for v, ks in begun.items() for x in (F.lit(v), F.array(*map(F.lit, ks)))])
    found_in = F.flatten(F.transform(F.flatten(F.transform(normal, lambda s: F.regexp_extract_all(s, at, 1))), lambda v: ids[v]))
    none = F.array().cast("array<string>")
    out = docs.select(F.col(id_col), F.when(maybe, found_in).otherwise(none).alias("sentence_ids"))
    line = F.concat(F.lit("\n"), F.array_join("sentence_ids", "\n"), F.lit("\n"))
    match = [line.rlike("(?s)" + ".*".join(f"\n{re.escape(s)}(?=\n)" for s in r.sequence)) for r in rules]
    free = [reduce(lambda a, j: a & ~match[j], by, match[i]) for i, by in enumerate(claimed(rules))]
    found = [F.when(ok, F.lit(r.licence)) for ok, r in zip(free, rules, strict=True)]
    got = F.array_sort(F.array_distinct(F.array_compact(F.array(*found))))
    return out.select(id_col, "sentence_ids", F.when(F.size("sentence_ids") > 0, got).otherwise(none).alias("licenses")).withColumn("n_licenses", F.size("licenses").cast("long"))


def op6_license_rules(spark, sf_dir: str) -> DataFrame:
    got = scan_licenses(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return got.select("doc_id", F.array_join("sentence_ids", ",").alias("sentence_ids"), F.array_join("licenses", ",").alias("licenses"), "n_licenses")


def _sql() -> str:
    trigger = "|".join(map(re.escape, TRIGGERS))
    code = " ".join(f"WHEN contains(' ' || s || ' ', ' {v} ') THEN '{k}'" for k, v in sorted(SENTENCES.items(), key=lambda x: -len(x[1])))
    show = lambda r: "regexp_matches(line, '" + "[\\s\\S]*".join(f"\\n{s}\\n" if len(r.sequence) == 1 else f"{s}\\n" for s in r.sequence) + "')"
    found = ", ".join("CASE WHEN " + " AND NOT ".join(show(x) for x in (r, *(RULES[k] for k in by))) + f" THEN '{r.licence}' END" for r, by in zip(RULES, claimed(RULES), strict=True))
    return f"""
WITH cut AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[.!?;:]+[ \\t\\r]+|[.!?;:]*\\n+|[.!?;:]+$'), lambda x: regexp_matches(x, '(?i){trigger}')) AS hot FROM documents),
normal AS (SELECT doc_id, list_transform(hot, lambda x: trim(regexp_replace(lower(x), '[^a-z0-9]+', ' ', 'g'))) AS hot FROM cut),
ids AS (SELECT doc_id, list_filter(list_transform(hot, lambda s: CASE {code} END), lambda x: x IS NOT NULL) AS ids FROM normal),
lines AS (SELECT doc_id, ids, chr(10) || array_to_string(ids, chr(10)) || chr(10) AS line FROM ids),
got AS (SELECT doc_id, ids, list_sort(list_distinct(list_filter([{found}], lambda x: x IS NOT NULL))) AS found FROM lines)
SELECT doc_id, coalesce(array_to_string(ids, ','), '') AS sentence_ids, coalesce(array_to_string(found, ','), '') AS licenses, CAST(len(found) AS BIGINT) AS n_licenses FROM got
"""


OP6_SQL = _sql()
