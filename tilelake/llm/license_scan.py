"""Licence scans: Dice coefficient over distinct word bigrams between licence templates and units of a text.

The units of a text are its lines, the whole text, and spans of words, whatever lines they stand in, so that wrapped and
embedded notices count. Where the whole text or a line has matched, no span is looked for. The best span begins and ends
with a bigram of the template: cutting off what is before or after lowers no coefficient. Two exact prunings come before any coefficient is computed:

* To reach a coefficient of t, a unit must share more than a share t / (2 - t) of a template's m bigrams. So it must
  hold one of any floor(m - m t / (2 - t)) + 1 of them. One regular expression over a few bigrams per template finds
  the texts that can match at all.
* A unit of n bigrams can only reach t with a template of m if m t / (2 - t) <= n <= m (2 - t) / t.

Everything is a built-in expression within one row: no shuffle, no join, no Python.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Licence notices, as their licences or common practice word them.
TEMPLATES = [
    ("MIT", "Released under the MIT License."),
    ("MIT-permission", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0-header", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0-header", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
]

LEAST_DICE = 0.8


def words_of(text: str) -> list[str]:
    return re.sub("[^a-z0-9]+", " ", text.lower()).split()


def bigrams_of(text: str) -> list[str]:
    words = words_of(text)
    return list(dict.fromkeys(f"{a} {b}" for a, b in zip(words, words[1:])))


def _needed(bigrams: list[str], least: float) -> list[str]:
    """Bigrams of which each unit that reaches `least` has one; those of long words, as they are rare in other text."""
    m = len(bigrams)
    count = int(m - m * least / (2 - least) + 1e-9) + 1
    return sorted(bigrams, key=lambda x: (-min(map(len, x.split())), -len(x), x))[:count]


def scan_licenses(docs: DataFrame, templates=TEMPLATES, least: float = LEAST_DICE, text: str = "text") -> DataFrame:
    """doc_id, n_matches, best_license, best_dice, licenses, matches: one row per row of docs.

    matches lists (line, license, dice) of each unit and template that reach `least`; line counts from 1, 0 is the
    whole text, a span has the line it begins in. Of spans of a template that overlap, the highest stays, of equal ones
    the first; a span has at most m (2 - t) / t bigrams, repeated ones counted, or as many as the template. licenses are the distinct names in order, joined by commas. best is the highest coefficient, of equal
    ones the last name. Null, empty and one-word texts match nothing: 0, null, null, "", []. A template of fewer than
    two words has no bigrams and is refused.
    """
    known = [(name, bigrams_of(body)) for name, body in templates]
    if not all(b for _, b in known):
        raise ValueError("a template needs at least two words")
    body = F.coalesce(F.col(text), F.lit(""))
    asked = sorted({x for _, b in known for x in _needed(b, least)})
    # White space, signs and letters beyond ASCII separate words alike.
    gate = "(?i)(?<![a-z0-9])(" + "|".join(x.replace(" ", "[^a-z0-9]+") for x in asked) + ")(?![a-z0-9])"
    table = F.array(
        *[
            F.struct(
                F.lit(name).alias("license"),
                F.array(*map(F.lit, b)).alias("bigrams"),
                F.lit(len(b)).alias("m"),
                F.lit(math.ceil(len(b) * least / (2 - least) - 1e-9)).alias("shared"),
                F.lit(max(len(words_of(body)) - 1, int(len(b) * (2 - least) / least + 1e-9))).alias("longest"),
            )
            for (name, b), (_, body) in zip(known, templates, strict=True)
        ]
    )

    def words_in(unit):
        return F.split(F.trim(F.regexp_replace(F.lower(unit), "[^a-z0-9]+", " ")), " ")

    def grams(unit):
        words = words_in(unit)
        pairs = F.zip_with(
            F.slice(words, 1, F.greatest(F.size(words) - 1, F.lit(0))),
            F.slice(words, 2, F.greatest(F.size(words) - 1, F.lit(0))),
            lambda a, b: F.concat_ws(" ", a, b),
        )
        return F.array_distinct(pairs)

    def of_unit(unit, line):
        fits = F.filter(
            F.col("_templates"),
            lambda t: (F.size(unit) >= t["m"] * (least / (2 - least))) & (F.size(unit) <= t["m"] * ((2 - least) / least)),
        )
        return F.transform(
            fits,
            lambda t: F.struct(
                line.alias("line"),
                t["license"].alias("license"),
                (2.0 * F.size(F.array_intersect(unit, t["bigrams"])) / (F.size(unit) + t["m"])).alias("dice"),
            ),
        )

    def bound(value, f):
        """f of the value, which is worked out once; inside a lambda it would be at each use."""
        return F.transform(F.array(value), f)[0]

    def span_matches(pairs):
        """Matches of spans, given (g, line) of each two words that follow one another."""
        listed = sorted({x for _, b in known for x in b})
        places = F.transform(pairs, lambda p, k: F.struct(p["g"].alias("g"), p["line"].alias("line"), k.alias("k")))
        return bound(
            F.filter(places, lambda p: p["g"].isin(listed)),
            lambda hits: F.flatten(
                F.transform(
                    F.col("_templates"),
                    lambda t: bound(F.filter(hits, lambda p: F.array_contains(t["bigrams"], p["g"])), lambda own: of_template(pairs, t, own)),
                )
            ),
        )

    def of_template(pairs, t, own):
        def span(a, b):
            unit = F.array_distinct(F.transform(F.slice(pairs, a["k"] + 1, b["k"] - a["k"] + 1), lambda p: p["g"]))
            dice = bound(unit, lambda u: 2.0 * F.size(F.array_intersect(u, t["bigrams"])) / (F.size(u) + t["m"]))
            return F.struct(dice.alias("dice"), (-a["k"]).alias("start"), (-b["k"]).alias("end"), a["line"].alias("line"))

        def best(a, i):
            near = F.filter(F.slice(own, i + t["shared"], t["longest"]), lambda b: b["k"] - a["k"] < t["longest"])
            return F.array_max(F.transform(near, lambda b: span(a, b)))

        high = F.filter(F.transform(own, best), lambda x: x["dice"] >= least)

        def chosen(all_):
            beats = lambda y, x: (y["start"] >= x["end"]) & (x["start"] >= y["end"]) & (F.struct(y["dice"], y["start"]) > F.struct(x["dice"], x["start"]))
            return F.filter(all_, lambda x: ~F.exists(all_, lambda y: beats(y, x)))

        return F.transform(
            bound(high, chosen),
            lambda x: F.struct(x["line"].alias("line"), t["license"].alias("license"), x["dice"].alias("dice")),
        )

    def tokens(line, i):
        """Words with their line; a line that has matched is a gap that no bigram of a template spans."""
        words = F.filter(words_in(line), lambda w: w != "")
        words = F.when(F.exists("matches", lambda m: m["line"] == i + 1), F.array(F.lit(""))).otherwise(words)
        return F.transform(words, lambda w: F.struct(w.alias("w"), (i + 1).alias("line")))

    def following(words):
        n = F.greatest(F.size(words) - 1, F.lit(0))
        return F.zip_with(
            F.slice(words, 1, n),
            F.slice(words, 2, n),
            lambda a, b: F.struct(F.concat_ws(" ", a["w"], b["w"]).alias("g"), a["line"].alias("line")),
        )

    units = F.transform(F.concat(F.array(body), F.split(body, "\n")), grams)
    found = F.filter(
        F.flatten(F.transform("_units", of_unit)), lambda x: x["dice"] >= least
    )
    empty = F.expr("cast(array() as array<struct<line:int,license:string,dice:double>>)")
    rows = docs.select("doc_id", body.alias("_body"), F.when(body.rlike(gate), units).alias("_units")).withColumn("_templates", table)
    rows = rows.select("doc_id", "_body", "_templates", found.alias("matches"))
    spread = bound(F.flatten(F.transform(F.split("_body", "\n"), tokens)), following)
    spans = F.when(~F.exists("matches", lambda m: m["line"] == 0), bound(spread, span_matches))
    rows = rows.select("doc_id", F.coalesce(F.concat("matches", F.coalesce(spans, empty)), empty).alias("matches"))
    best = F.array_max(F.transform("matches", lambda x: F.struct(x["dice"].alias("dice"), x["license"].alias("license"))))
    return rows.select(
        "doc_id",
        F.size("matches").cast("long").alias("n_matches"),
        best["license"].alias("best_license"),
        F.round(best["dice"], 6).alias("best_dice"),
        F.array_join(F.array_sort(F.array_distinct(F.transform("matches", lambda x: x["license"]))), ",").alias("licenses"),
        "matches",
    )


def oracle(templates=TEMPLATES, least: float = LEAST_DICE) -> str:
    rows = ", ".join("('{}', '{}')".format(n, " ".join(words_of(b))) for n, b in templates)
    return rf"""
WITH templates(license, body) AS (VALUES {rows}),
units AS (
  SELECT doc_id, 0 AS line, coalesce(text, '') AS u FROM documents
  UNION ALL
  SELECT doc_id, line, part AS u FROM (
    SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS part,
           generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS line FROM documents)),
words AS (SELECT doc_id, line, string_split(trim(regexp_replace(lower(u), '[^a-z0-9]+', ' ', 'g')), ' ') AS w FROM units),
grams AS (
  SELECT doc_id, line, list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS g FROM words),
marks AS (
  SELECT license, list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS t
  FROM (SELECT license, string_split(body, ' ') AS w FROM templates)),
found AS (
  SELECT * FROM (
    SELECT doc_id, line, license, 2.0::DOUBLE * len(list_intersect(g, t)) / (len(g) + len(t)) AS dice
    FROM grams, marks
    WHERE len(g) > 0 AND len(g) >= len(t) * {least / (2 - least)} AND len(g) <= len(t) * {(2 - least) / least})
  WHERE dice >= {least})
SELECT d.doc_id, count(f.license) AS n_matches, arg_max(f.license, (f.dice, f.license)) AS best_license,
       round(max(f.dice), 6) AS best_dice, coalesce(string_agg(DISTINCT f.license, ',' ORDER BY f.license), '') AS licenses
FROM documents d LEFT JOIN found f USING (doc_id) GROUP BY d.doc_id
"""
