"""License scans: normalised text units against licence templates by Dice over word bigrams. DataFrame functions only.

Units are whole texts, paragraphs and lines, and, where none of these matches a template, runs of as many words as the
template has, wherever they stand. Two bigram sets of sizes a and b can't reach a Dice coefficient of t unless
b is between a*t/(2-t) and a*(2-t)/t, so templates are spread over the sizes they can match and joined on size: units of
other sizes are never compared. Before that, texts and units without any of the words that a match can't lack are left
out. The coefficient is exact, on full sets. Runs of words are looked for in overlapping stretches of text that share
enough bigrams with the template.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Short public notices by SPDX identifier.
TEMPLATES = {
    "MIT": "Released under the MIT License",
    "MIT-permission": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0",
    "Apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "GPL-3.0-or-later": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "GPL-2.0": "This work is licensed under the GNU General Public License, version 2",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3",
    "LGPL-2.1": "This work is licensed under the GNU Lesser General Public License, version 2.1",
    "LGPL-3.0": "This work is licensed under the GNU Lesser General Public License, version 3",
    "AGPL-3.0": "This work is licensed under the GNU Affero General Public License, version 3",
    "GPL": "Licensed under the GNU General Public License",
    "LGPL": "Licensed under the GNU Lesser General Public License",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "Unlicense": "This is free and unencumbered software released into the public domain.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License",
    "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License",
    "CC0-1.0": "To the extent possible under law, the author has dedicated all copyright and related rights to the public domain",
    "All-rights-reserved": "All rights reserved",
}
for _kind, _name in {"BY": "", "BY-SA": "-ShareAlike", "BY-NC": "-NonCommercial", "BY-NC-SA": "-NonCommercial-ShareAlike", "BY-ND": "-NoDerivatives", "BY-NC-ND": "-NonCommercial-NoDerivatives"}.items():
    for _version, _where in {"4.0": "International", "3.0": "Unported"}.items():
        TEMPLATES[f"CC-{_kind}-{_version}"] = f"This work is licensed under a Creative Commons Attribution{_name} {_version} {_where} License"
        TEMPLATES[f"CC-{_kind}-{_version}-short"] = f"Licensed under CC {_kind} {_version}"

#: Words of most texts: no good anchors while others are left.
PLAIN = frozenset("a all and any as at by for from in is it may not of on or the this to under use with work you".split())
#: Words by which a long text's stretches advance; each reaches a template's length further.
STRIDE = 128


def words(text: Column) -> Column:
    """Lower-case words: punctuation is white space, so layout and marks don't matter."""
    return F.filter(F.split(F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", " "), " "), lambda w: w != "")


def _pairs(w: Column) -> Column:
    return F.zip_with(F.slice(w, 1, F.greatest(F.size(w) - 1, F.lit(0))), F.slice(w, 2, F.greatest(F.size(w) - 1, F.lit(0))), lambda a, b: F.concat_ws(" ", a, b))


def bigrams(w: Column) -> Column:
    """Distinct word bigrams; a single word is its own, none gives an empty set."""
    return F.when(F.size(w) == 1, w).otherwise(F.array_distinct(_pairs(w)))


def _plain(text: str) -> list[str]:
    return "".join(c if c.isalnum() else " " for c in text.lower()).split()


def _grams(text: str) -> set[tuple]:
    w = _plain(text)
    return set(zip(w, w[1:], strict=False)) or {(x,) for x in w}


def anchors(templates: dict[str, str], min_dice: float) -> list[str]:
    """Words of which every matching unit holds at least one.

    A unit that reaches the coefficient t shares at least t/(2-t) of a template's bigrams. Once fewer bigrams than that
    are free of the chosen words, no unit can do without them. Long words are chosen first, since they are rare, and
    those of most texts last.
    """
    chosen: set[str] = set()
    for text in templates.values():
        grams = _grams(text)
        need = math.ceil(len(grams) * min_dice / (2 - min_dice) - 1e-9)
        free = [g for g in grams if not chosen & set(g)]
        for word in sorted(set(_plain(text)), key=lambda x: (x in PLAIN, -len(x), x)):
            if len(free) < need:
                break
            chosen.add(word)
            free = [g for g in free if word not in g]
    return sorted(chosen)


def _runs(docs: DataFrame, known: DataFrame, templates: dict[str, str], min_dice: float, some: list[str]) -> DataFrame:
    """Runs of as many words as a template has that reach ``min_dice``: (doc_id, license, dice, unit, n_units).

    Neighbouring runs that reach it are one unit. A template all of whose bigrams are another's is not found within that one.
    """
    longest = max((len(_plain(t)) for t in templates.values()), default=1)
    grams = {k: _grams(t) for k, t in templates.items()}
    within = {k: [o for o in grams if grams[k] < grams[o]] for k in grams}
    text = docs.select("doc_id", F.explode(F.array(words(F.col("text")))).alias("w")).filter(F.size("w") > 0)
    part = text.select("doc_id", F.posexplode(F.transform(F.sequence(F.lit(0), F.size("w") - 1, F.lit(STRIDE)), lambda a: F.slice("w", a + 1, STRIDE + longest - 1))).alias("at", "c"))
    part = part.filter(F.arrays_overlap("c", F.array(*[F.lit(x) for x in some])))
    part = part.select("doc_id", "at", F.explode(F.array(F.struct("c", _pairs(F.col("c")).alias("g")))).alias("p")).select("doc_id", "at", "p.c", "p.g")
    pairs = part.join(F.broadcast(known.withColumn("need", F.ceil(F.col("tn") * (min_dice / (2 - min_dice)) - 1e-9))), F.size(F.array_intersect(F.when(F.col("m") == 1, F.col("c")).otherwise(F.col("g")), "t")) >= F.col("need"))
    pairs = pairs.filter(F.size("c") >= F.col("m")).withColumn("g", F.when(F.col("m") == 1, F.col("c")).otherwise(F.col("g")))

    def run(s: Column) -> Column:
        here = F.slice("g", s, F.greatest(F.col("m") - 1, F.lit(1)))
        dice = 2 * F.size(F.array_intersect(here, "t")) / (F.size(F.array_distinct(here)) + F.col("tn"))
        return F.struct(dice.alias("dice"), (s + F.col("at") * STRIDE).alias("start"), F.col("m").alias("m"), F.col("license").alias("license"), F.array_join(F.slice("c", s, F.col("m")), " ").alias("unit"))

    starts = F.sequence(F.lit(1), F.least(F.lit(STRIDE), F.size("c") - F.col("m") + 1))
    hits = pairs.select("doc_id", F.explode(F.transform(starts, run)).alias("h")).filter(F.col("h.dice") >= min_dice)
    larger = F.create_map(*[x for k, v in within.items() if v for x in (F.lit(k), F.array(*[F.lit(o) for o in v]))]) if any(within.values()) else None
    if larger is not None:
        inside = lambda h, o: F.coalesce(F.array_contains(larger[h["license"]], o["license"]), F.lit(False)) & (o["start"] <= h["start"]) & (h["start"] + h["m"] <= o["start"] + o["m"])
        together = hits.groupBy("doc_id").agg(F.collect_list("h").alias("hs"))
        hits = together.select("doc_id", F.explode(F.filter("hs", lambda h: ~F.exists("hs", lambda o: inside(h, o)))).alias("h"))
    before = F.lag("h.start").over(Window.partitionBy("doc_id", "h.license").orderBy("h.start"))
    hits = hits.withColumn("new", (F.coalesce(F.col("h.start") - before, F.lit(2)) > 1).cast("long"))
    return hits.groupBy("doc_id", F.col("h.license").alias("license")).agg(F.max("h.dice").alias("dice"), F.max_by("h.unit", F.struct("h.dice", "h.unit")).alias("unit"), F.sum("new").alias("n_units"))


def scan_licenses(docs: DataFrame, *, templates: dict[str, str] = TEMPLATES, min_dice: float = 0.8) -> DataFrame:
    """Matches (doc_id, license, dice, unit, n_units): per document and template the best coefficient and where.

    ``unit`` is the text of the best unit (ties: the shortest, then the last in order), ``n_units`` how many units reached ``min_dice``. Where
    only runs of words do, ``unit`` is the best run's words in lower case. Wordings that differ in a version or a letter's
    worth of terms are alike, so one notice can reach several templates: the highest ``dice`` tells which it is. Null and
    empty texts match nothing. Repeated doc_ids are one document, whose equal units count once.
    """
    spark = docs.sparkSession
    rows = spark.createDataFrame(sorted(templates.items()), "license string, template string")
    known = rows.select("license", bigrams(words(F.col("template"))).alias("t"), F.size(words(F.col("template"))).alias("m")).withColumn("tn", F.size("t")).filter("tn > 0")
    # each template at every size it can match: about tn * (2/t - t/2) rows
    sizes = known.withColumn("n", F.explode(F.sequence(F.ceil(F.col("tn") * (min_dice / (2 - min_dice)) - 1e-9).cast("int"), F.floor(F.col("tn") * ((2 - min_dice) / min_dice) + 1e-9).cast("int"))))
    some = anchors(templates, min_dice)
    long, short = [w for w in some if len(w) > 3], [w for w in some if len(w) <= 3]
    # short words stand within many others
    whole = [r"(?<![\p{L}\p{N}])(?:" + "|".join(short) + r")(?![\p{L}\p{N}])"] if short else []
    holds = lambda c: reduce(lambda a, b: a | b, [F.contains(F.lower(c), F.lit(w)) for w in long] + [F.lower(c).rlike(w) for w in whole], F.lit(False))
    docs = docs.select("doc_id", "text").filter(holds(F.col("text"))).distinct()  # only texts that can match are dealt out
    text = F.coalesce("text", F.lit(""))
    # a whole text or paragraph of several lines is a unit besides its lines
    units = docs.select("doc_id", F.explode(F.array_distinct(F.concat(F.split(text, r"\n"), F.split(text, r"\n\s*\n"), F.array(text)))).alias("unit")).filter(holds(F.col("unit"))).distinct()
    # no bound by length: only the number of distinct bigrams tells whether a unit is too large, and long units can repeat few
    unit_words = units.withColumn("w", words(F.col("unit"))).withColumn("u", bigrams(F.col("w"))).withColumn("n", F.size("u")).filter("n > 0")
    dice = 2 * F.size(F.array_intersect("u", "t")) / (F.col("n") + F.col("tn"))
    found = (
        unit_words.join(F.broadcast(sizes), "n")
        .withColumn("dice", dice)
        .filter(F.col("dice") >= min_dice)
        .groupBy("doc_id", "license")
        .agg(F.max("dice").alias("dice"), F.max_by(F.trim("unit"), F.struct("dice", -F.length("unit"), "unit")).alias("unit"), F.count("*").alias("n_units"))
    )
    # a licence found by layout stays as it is; runs add those that layout hides
    best = lambda c: F.min_by(c, "by").alias(c)
    both = found.withColumn("by", F.lit(0)).unionByName(_runs(docs, known, templates, min_dice, some).withColumn("by", F.lit(1)))
    return both.groupBy("doc_id", "license").agg(best("dice"), best("unit"), best("n_units"))
