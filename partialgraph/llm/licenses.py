"""Licence notices: normalised text against templates by Dice coefficient over word bigrams.

One narrow projection of DataFrame functions: no join, no shuffle.  Candidate segments are the
lines of a text, the whole text and, for templates that neither matches, stretches of as many
words as the template anywhere in the text.  A segment of n bigrams can reach the least
coefficient only against templates of n * t / (2 - t) to n * (2 - t) / t bigrams, so most lines
are left after their words have been counted.  Stretches are tried only for templates of which
the text holds t / (2 - t) of the bigrams, and only in texts with a word that these need.
"""

from __future__ import annotations

from pathlib import Path

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LEAST_PERCENT = 80
#: The line of a match that is a stretch of words.
STRETCH = -2

#: Notices by which works name their licence.
TEMPLATES = (
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License."),
    ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "This project is licensed under the terms of the MIT license."),
    ("MIT", "SPDX-License-Identifier: MIT"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("GPL-3.0-or-later", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3."),
    ("BSD-3-Clause", "Released under the BSD 3-Clause License."),
    ("BSD-2-Clause", "Released under the BSD 2-Clause License."),
    ("BSD-3-Clause", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("ISC", "Released under the ISC License."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-SA-4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    ("CC0-1.0", "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
)

#: Whole licences, numbered after the notices; only stretches of a text are compared with them.
FULL_TEXTS = tuple((p.stem, p.read_text(encoding="utf-8")) for p in sorted((Path(__file__).parent / "license_texts").glob("*.txt")))
#: Words too common to tell that a text may hold a notice.
_COMMON = frozenset(
    "a all an and any are as at be by can copy except for form from general if in including is it may mit must not notice of on only or other "
    "particular possible project provided related shall source subject such that the this to under use version with without work works you your 0 2 3 4".split()
)


def _words(text: str) -> list[str]:
    return "".join(c.lower() if c.isascii() and c.isalnum() else " " for c in text).split()


def template_bigrams() -> list[tuple[int, str, list[str]]]:
    """(number, licence, sorted distinct word bigrams) of each template."""
    return [(i, name, sorted({f"{a} {b}" for a, b in zip(w, w[1:])})) for i, (name, text) in enumerate(TEMPLATES) for w in [_words(text)]]


def _telling(grams: set[str], percent: int) -> set[str]:
    """Words of which each text with enough of these bigrams holds one."""
    left, out = set(grams), set()
    while len(left) * (200 - percent) >= len(grams) * percent:
        gain = {}
        for g in left:
            for w in set(g.split()) - _COMMON:
                gain[w] = gain.get(w, 0) + 1
        best = max(gain or {w: 0 for g in left for w in g.split()}, key=lambda w: (gain.get(w, 0), len(w), w))
        out.add(best)
        left = {g for g in left if best not in g.split()}
    return out


def _pairs(words: Column) -> Column:
    return F.zip_with(F.slice(words, 1, F.size(words) - 1), F.slice(words, 2, F.size(words) - 1), lambda a, b: F.concat(a, F.lit(" "), b))


def _bigrams(words: Column) -> Column:
    return F.array_distinct(_pairs(words))


def _ascii_only(text: Column) -> Column:
    """The text without the two letters that are no ASCII but have an ASCII letter in lower case."""
    odd = [F.lit(chr(0x130)), F.lit(chr(0x212A))]
    return F.when(F.contains(text, odd[0]) | F.contains(text, odd[1]), F.replace(F.replace(text, odd[0], F.lit(" ")), odd[1], F.lit(" "))).otherwise(text)


def _normal_words(segment: Column) -> Column:
    """Runs of ASCII letters and digits in lower case; split apart, which is far cheaper than replacing the rest."""
    return F.array_remove(F.split(F.lower(segment), "[^a-z0-9]+"), "")


_MATCH = "array<struct<line:int,template:int,license:string,percent:int>>"


def _bound(value: Column, body) -> Column:
    """body(value) with value computed once; body gives an array."""
    return F.flatten(F.transform(F.array(value), body))


def _matches(words: Column, line: Column, percent: int) -> Column:
    """Matches of a segment's words; the segment is the text of a line or of the document."""
    made = [F.struct(F.lit(i).alias("template"), F.lit(n).alias("license"), F.array(*map(F.lit, g)).alias("grams")) for i, n, g in template_bigrams()]
    sizes = [len(g) for _, _, g in template_bigrams()]
    few, most = min(sizes) * percent / (200 - percent), max(sizes) * (200 - percent) / percent
    templates = F.array(*made)

    def score(own: Column) -> Column:
        fits = lambda t: (F.size(own) * (200 - percent) >= F.size(t["grams"]) * percent) & (F.size(own) * percent <= F.size(t["grams"]) * (200 - percent))
        dice = lambda t: F.floor(200 * F.size(F.array_intersect(own, t["grams"])) / (F.size(own) + F.size(t["grams"]))).cast("int")
        rows = F.transform(F.filter(templates, fits), lambda t: F.struct(line.cast("int").alias("line"), t["template"].alias("template"), t["license"].alias("license"), dice(t).alias("percent")))
        return F.filter(rows, lambda m: m["percent"] >= percent).cast(_MATCH)

    none = F.array().cast(_MATCH)
    # Every distinct word but the first ends a bigram of its own.
    fits = (F.size(words) > few) & (F.size(F.array_distinct(words)) - 1 <= most)
    return F.when(fits, _bound(_bigrams(words), score)).otherwise(none)


def _stretches(words: Column, percent: int, but: Column) -> Column:
    """The best stretch of a text's words for each template whose number is not in ``but``."""
    made, telling, every = [], set(), set()
    for i, (name, text) in enumerate((*TEMPLATES, *FULL_TEXTS)):
        own = _words(text)
        grams = {f"{a} {b}" for a, b in zip(own, own[1:])}
        telling |= _telling(grams, percent)
        every |= grams
        listed = F.split(F.lit("|".join(sorted(grams))), "[|]")
        made.append(F.struct(F.lit(i).alias("template"), F.lit(name).alias("license"), listed.alias("grams"), F.lit(len(own) - 1).alias("long")))
    templates = F.array(*made)

    def near(pairs: Column) -> Column:
        def best(t: Column) -> Column:
            def score(at: Column) -> Column:
                own = F.array_distinct(F.slice(pairs, at, t["long"]))
                return F.floor(200 * F.size(F.array_intersect(own, t["grams"])) / (F.size(own) + F.size(t["grams"]))).cast("int")

            last = F.greatest(F.lit(1), F.size(pairs) - t["long"] + 1)
            starts = F.filter(F.sequence(F.lit(1), last), lambda at: (at == last) | F.array_contains(t["grams"], F.element_at(pairs, at)))
            return F.struct(F.lit(STRETCH).alias("line"), t["template"].alias("template"), t["license"].alias("license"), F.array_max(F.transform(starts, score)).alias("percent"))

        def among(held: Column) -> Column:
            enough = lambda t: F.size(F.array_intersect(held, t["grams"])) * (200 - percent) >= F.size(t["grams"]) * percent
            some = F.filter(templates, lambda t: ~F.array_contains(but, t["template"]) & enough(t))
            return F.filter(F.transform(some, best), lambda m: m["percent"] >= percent).cast(_MATCH)

        # One pass leaves the few bigrams that any template has; templates are compared with these.
        return _bound(F.array_intersect(pairs, F.split(F.lit("|".join(sorted(every))), "[|]")), among)

    maybe = (F.size(words) > 1) & F.arrays_overlap(words, F.split(F.lit(" ".join(sorted(telling))), " "))
    return F.when(maybe, _bound(_pairs(words), near)).otherwise(F.array().cast(_MATCH))


def scan_licenses(docs: DataFrame, percent: int = LEAST_PERCENT, into: str = "licenses") -> DataFrame:
    """docs with ``into``: matches (line, template, license, percent) of each text.

    Lines are numbered from 0; line -1 is the whole text.  Line -2 is the best stretch of as many
    words as the template, for notices and whole licences that no line nor the whole text
    matches; it begins with a bigram of the template or ends with the text.  A match has a Dice coefficient of at
    least ``percent`` hundredths over distinct bigrams of ASCII words in lower case (rounded
    down in ``percent``).  Null, empty and one-word segments match nothing; all rows and other
    columns stay, and a column called ``into`` is replaced.
    """
    text = _ascii_only(F.coalesce(docs["text"], F.lit("")))
    lines = F.split(text, "\n", -1)

    def match(rows: Column) -> Column:
        def of_text(words: Column) -> Column:
            each = F.flatten(F.transform(rows, lambda w, i: _matches(w, i, percent)))
            whole = F.when(F.size(rows) > 1, _matches(words, F.lit(-1), percent)).otherwise(F.array().cast(_MATCH))
            more = lambda m: F.concat(m, _stretches(words, percent, F.transform(m, lambda x: x["template"])))
            return _bound(F.concat(each, whole), more)

        return _bound(F.flatten(rows), of_text)

    found = _bound(F.transform(lines, _normal_words), match)
    return docs.withColumn(into, F.array_sort(found))


def digest(docs: DataFrame) -> DataFrame:
    """(doc_id, n_matches, best percent, licences and lines as text) of every document."""
    found = scan_licenses(docs.select("doc_id", "text"), into="found")
    told = F.array_join(F.transform("found", lambda m: F.concat_ws(":", m["line"].cast("string"), m["template"].cast("string"), m["percent"].cast("string"))), ",")
    return found.select(
        "doc_id", F.size("found").cast("long").alias("n_matches"), F.coalesce(F.array_max(F.transform("found", lambda m: m["percent"])), F.lit(0)).alias("best_percent"),
        F.array_join(F.array_sort(F.array_distinct(F.transform("found", lambda m: m["license"]))), ",").alias("licenses"), told.alias("matches"),
    )


def oracle(percent: int = LEAST_PERCENT) -> str:
    """DuckDB SQL of the digest over ``documents``."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    rows = ", ".join(f"({i}, {quote(n)}, [{', '.join(map(quote, g))}])" for i, n, g in template_bigrams())
    words = lambda x: f"string_split(trim(lower(regexp_replace({x}, '[^A-Za-z0-9]+', ' ', 'g'))), ' ')"
    return f"""WITH templates(template, license, grams) AS (VALUES {rows}),
texts AS (SELECT doc_id, coalesce(text, '') AS text, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
segments AS (SELECT doc_id, i - 1 AS line, {words('lines[i]')} AS w FROM (SELECT doc_id, lines, unnest(range(1, len(lines) + 1)) AS i FROM texts)
  UNION ALL SELECT doc_id, -1, {words('text')} FROM texts WHERE len(lines) > 1),
grams AS (SELECT doc_id, line, list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS own FROM segments WHERE len(w) > 1),
scored AS (SELECT doc_id, line, template, license, (200 * len(list_intersect(own, t.grams)) // (len(own) + len(t.grams)))::INT AS percent
  FROM grams g JOIN templates t ON len(own) * {200 - percent} >= len(t.grams) * {percent} AND len(own) * {percent} <= len(t.grams) * {200 - percent}),
told AS (SELECT doc_id, count(*) AS n_matches, max(percent) AS best_percent, string_agg(DISTINCT license, ',' ORDER BY license) AS licenses,
  string_agg(line || ':' || template || ':' || percent, ',' ORDER BY line, template) AS matches FROM scored WHERE percent >= {percent} GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_matches, 0)::BIGINT AS n_matches, coalesce(best_percent, 0)::INT AS best_percent, coalesce(licenses, '') AS licenses, coalesce(matches, '') AS matches FROM documents d LEFT JOIN told USING (doc_id)"""


__all__ = ["scan_licenses", "digest", "oracle", "template_bigrams"]
