"""Licence scan with DataFrame functions only.

Each line and each paragraph of a text is normalised (lower case, words of letters and
digits) and compared to licence templates by the Dice coefficient over bags of word
bigrams. A unit is compared only to templates whose size bound allows the threshold: with
A and T bigrams the coefficient is at most 2*min(A,T)/(A+T). No Python runs and nothing is
shuffled.

Defined cases: a null or empty text has no units; units under two words have no bigrams;
several templates may hit one unit; ties for the best go to the earlier template in the
alphabet; repeated rows stay; other columns are ignored.
"""

from __future__ import annotations

import functools
import math
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

THRESHOLD = 0.8

# Public licence notices.
TEMPLATES = {
    "apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-notice": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0',
    "bsd-3-clause": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "cc-by-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-nc-4.0": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa-4.0": "Licensed under CC BY-SA 4.0.",
    "gpl-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "mit": "Released under the MIT License.",
    "mit-notice": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:',
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
}


def template_bigrams(text: str) -> list[str]:
    """Bigrams numbered by their occurrence, so that set operations treat bags."""
    words = re.findall(r"[a-z0-9]+", text.lower())
    seen: dict[str, int] = {}
    out = []
    for a, b in zip(words, words[1:], strict=False):
        pair = f"{a} {b}"
        seen[pair] = seen.get(pair, 0) + 1
        out.append(f"{pair}#{seen[pair]}")
    return out


def bounds(size: int, threshold: float) -> tuple[int, int]:
    """Bigram counts that can reach the threshold against a template of this size."""
    low, high = size * threshold / (2 - threshold), size * (2 - threshold) / threshold
    # Units at the threshold itself count, so rounding must not narrow the bounds.
    return max(1, math.ceil(low - 1e-9)), math.floor(high + 1e-9)


def telling_words(grams: dict[str, list[str]], threshold: float) -> list[str]:
    """Words of which every hit holds one at least.

    A hit shares at least ``bounds(T)[0]`` of a template's T bigrams, so it holds one of any
    ``T - bounds(T)[0] + 1`` of them; long words are chosen until they lie in that many.
    """
    chosen: list[str] = []
    for own in grams.values():
        pairs = [set(g.partition("#")[0].split()) for g in own]
        need = len(own) - bounds(len(own), threshold)[0] + 1
        held = sum(any(w in p for w in chosen) for p in pairs)
        for word in sorted(set().union(*pairs), key=lambda w: (-len(w), w)):
            if held >= need:
                break
            chosen.append(word)
            held = sum(any(w in p for w in chosen) for p in pairs)
    return chosen


def let(value: Column, use) -> Column:
    """``use(value)`` with the value computed once (a lambda's argument is not inlined)."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _unit_bigrams(unit: Column) -> Column:
    """Bigrams of a normalised unit, numbered by occurrence like ``template_bigrams``."""

    def numbered(pairs: Column) -> Column:
        return F.transform(
            pairs, lambda p, i: F.concat(p, F.lit("#"), F.size(F.filter(F.slice(pairs, F.lit(1), i + 1), lambda q: q == p)).cast("string"))
        )

    def paired(words: Column) -> Column:
        n = F.size(words) - 1
        return F.zip_with(F.slice(words, F.lit(1), n), F.slice(words, F.lit(2), n), lambda a, b: F.concat_ws(" ", a, b))

    return let(let(F.split(unit, " "), paired), numbered)


def scan_licenses(
    df: DataFrame, templates: dict[str, str] | None = None, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """One row per row: units, hits, best licence with its coefficient, and all hits."""
    known = {k: template_bigrams(v) for k, v in sorted((templates or TEMPLATES).items())}
    known = {k: v for k, v in known.items() if v}
    limit = {k: bounds(len(v), threshold) for k, v in known.items()}
    least, most = min(x[0] for x in limit.values()), max(x[1] for x in limit.values())
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.lower(text).alias("_text"))
    # A paragraph of one line is that line again: only those of several lines are added.
    parts = F.filter(F.split("_text", r"\n[ \t\r]*\n"), lambda p: F.instr(p, "\n") > 0)
    rows = rows.select("doc_id", F.concat(F.split("_text", r"\r?\n"), parts).alias("_units"))
    rows = rows.select("doc_id", F.transform("_units", lambda u: F.trim(F.regexp_replace(u, "[^a-z0-9]+", " "))).alias("_units"))
    rows = rows.select("doc_id", F.filter("_units", lambda u: u != "").alias("_units"))
    gaps = lambda u: F.length(u) - F.length(F.replace(u, F.lit(" "), F.lit("")))  # noqa: E731  words less one: bigrams
    telling = telling_words(known, threshold)
    any_word = lambda u: functools.reduce(lambda a, b: a | b, (F.contains(u, F.lit(w)) for w in telling))
    rows = rows.select(
        "doc_id", F.size("_units").cast("bigint").alias("n_units"), F.filter("_units", lambda u: gaps(u).between(least, most) & any_word(u)).alias("_units")
    )

    def dice(u: Column) -> Column:
        return let(_unit_bigrams(u), lambda own: _against(u, own))

    def _against(u: Column, own: Column) -> Column:
        return F.transform(
            F.filter(
                F.array(*(F.struct(F.lit(k).alias("license"), F.array(*map(F.lit, v)).alias("grams"), F.lit(limit[k][0]).alias("low"), F.lit(limit[k][1]).alias("high")) for k, v in known.items())),
                lambda t: gaps(u).between(t["low"], t["high"]),
            ),
            lambda t: F.struct(
                (F.lit(2.0) * F.size(F.array_intersect(own, t["grams"])) / (gaps(u) + F.size(t["grams"]))).alias("dice"), t["license"].alias("license")
            ),
        )

    rows = rows.select("doc_id", "n_units", F.flatten(F.transform("_units", dice)).alias("_all"))
    rows = rows.select("doc_id", "n_units", F.filter("_all", lambda h: h["dice"] >= threshold).alias("_hits"))
    best = F.element_at(F.array_sort("_hits", lambda a, b: F.when(a["dice"] > b["dice"], -1).when(a["dice"] < b["dice"], 1).when(a["license"] < b["license"], -1).when(a["license"] > b["license"], 1).otherwise(0)), 1)
    found = F.size("_hits") > 0
    return rows.select(
        "doc_id",
        "n_units",
        F.size("_hits").cast("bigint").alias("n_hits"),
        F.when(found, best["license"]).alias("best_license"),
        F.when(found, best["dice"]).alias("best_dice"),
        F.concat_ws(",", F.array_sort(F.array_distinct(F.transform("_hits", lambda h: h["license"])))).alias("licenses"),
    )


def license_sql(templates: dict[str, str] | None = None, threshold: float = THRESHOLD) -> str:
    """The same scan as SQL over ``documents``, by joins of counted bigrams, without any bounds."""
    counted: dict[tuple[str, str], int] = {}
    for k, v in (templates or TEMPLATES).items():
        for g in template_bigrams(v):
            pair = (k, g.partition("#")[0])
            counted[pair] = counted.get(pair, 0) + 1
    rows = ", ".join(f"('{k}', '{g}', {n})" for (k, g), n in counted.items())
    return f"""
WITH templates(license, gram, n) AS (VALUES {rows}), sizes AS (SELECT license, sum(n) AS size FROM templates GROUP BY 1),
docs AS (SELECT row_number() OVER () AS row, doc_id::BIGINT AS doc_id, lower(coalesce(text, '')) AS body FROM documents),
pieces AS (SELECT row, unnest(list_concat(regexp_split_to_array(body, '\r?\n'), list_filter(regexp_split_to_array(body, '\n[ \t\r]*\n'), lambda p: contains(p, chr(10))))) AS u FROM docs),
units AS (SELECT row, row_number() OVER () AS unit, u FROM (SELECT row, trim(regexp_replace(u, '[^a-z0-9]+', ' ', 'g')) AS u FROM pieces) WHERE u <> ''),
words AS (SELECT row, unit, string_split(u, ' ') AS w FROM units),
grams AS (SELECT row, unit, len(w) - 1 AS own, unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS gram FROM words),
counted AS (SELECT row, unit, own, gram, count(*) AS n FROM grams GROUP BY ALL),
hits AS (SELECT row, license, 2.0::DOUBLE * shared / (own + size) AS dice FROM (
  SELECT row, unit, own, license, sum(least(c.n, t.n)) AS shared FROM counted c JOIN templates t USING (gram) GROUP BY ALL) JOIN sizes USING (license) WHERE 2.0::DOUBLE * shared / (own + size) >= {threshold}::DOUBLE),
found AS (SELECT row, count(*) AS n_hits, arg_min(license, (-dice, license)) AS best_license, max(dice) AS best_dice, string_agg(DISTINCT license, ',' ORDER BY license) AS licenses FROM hits GROUP BY 1)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_units, coalesce(n_hits, 0)::BIGINT AS n_hits, best_license, best_dice, coalesce(licenses, '') AS licenses
FROM docs LEFT JOIN (SELECT row, count(*) AS n FROM units GROUP BY 1) USING (row) LEFT JOIN found USING (row)"""
