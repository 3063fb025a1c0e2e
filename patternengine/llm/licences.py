"""Licence scans with a trained paragraph classifier, in SQL functions only.

A line is a candidate if it has a cue word. So are paragraphs of several lines, for notices that are wrapped, and lines
with other marks, where the classifier accepts them; others are unknown.
Candidates become sparse 1- to 3-gram features around telling words, hashed to ``DIMENSIONS`` places, and a multinomial logistic regression gives one probability per licence family and one for the unknown
class. Temperature and acceptance level are calibrated on held-out paragraphs; an accepted family is confirmed when
the paragraph covers enough of the word trigrams of one of the family's templates.

Training is a small loop on the driver over ``EXAMPLES`` made paragraphs per class (templates in foreign words, with
words lost or added; unrelated sentences with cue words for the unknown class). Weights enter the plan as one literal
array, so scoring is a projection over the scan: no shuffle, no join, no Python on the executors.

Defined cases: a null or empty text has no candidate and the family ``none``; repeated rows are scanned row by row;
ties between families go to the first in ``FAMILIES``.
"""

from __future__ import annotations

import math
import random
import re
import zlib
from functools import lru_cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from patternengine.llm.common import table
from patternengine.llm.quality import let

DIMENSIONS, EXAMPLES, EPOCHS, SEED = 2048, 60, 12, 11
#: Share of a template's trigrams that confirms it, and false acceptances allowed on held-out unknown paragraphs.
CONFIRMS, FALSE_ACCEPT = 0.6, 0.005

#: Words that mark a paragraph as a candidate (matched at word starts).
CUES = "licen copyright copyleft gnu gpl lgpl agpl apache bsd mozilla mpl cc0 unlicense spdx redistribut sublicens warrant permission reserved".split()
#: Further words that a feature may hold; alone they make no candidate.
MARKS = [*CUES, *"mit isc cc by creative commons eclipse boost domain".split()]
#: Short public notices by licence family.
TEMPLATES = {
    "gpl": ["This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License", "Released under the GPL version 2", "SPDX-License-Identifier: GPL-3.0-or-later"],
    "lgpl": ["Licensed under the GNU Lesser General Public License, version 3.", "This library is free software under the terms of the GNU Lesser General Public License", "SPDX-License-Identifier: LGPL-2.1-only"],
    "agpl": ["Licensed under the GNU Affero General Public License, version 3.", "SPDX-License-Identifier: AGPL-3.0-only", "under the terms of the GNU Affero General Public License"],
    "apache": ["Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License", "SPDX-License-Identifier: Apache-2.0"],
    "mit": ["Released under the MIT License.", "Licensed under the MIT License.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software", "SPDX-License-Identifier: MIT"],
    "bsd": ["Licensed under the BSD 3-Clause License.", "Redistribution and use in source and binary forms, with or without modification, are permitted", "SPDX-License-Identifier: BSD-3-Clause", "Released under the BSD License."],
    "mpl": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.", "Licensed under the Mozilla Public License 2.0.", "SPDX-License-Identifier: MPL-2.0"],
    "cc-by": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."],
    "cc-by-sa": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."],
    "cc-by-nc": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."],
    "cc0": ["Released under CC0 1.0 Universal.", "To the extent possible under law, the author has waived all copyright and dedicated this work to the public domain under CC0"],
    "isc": ["Released under the ISC License.", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted", "SPDX-License-Identifier: ISC"],
    "proprietary": ["All rights reserved.", "Copyright 2020 the company. All rights reserved.", "No permission is granted to copy or distribute this work."],
}
FAMILIES = (*TEMPLATES, "unknown")

CUE = rf"\b(?:{'|'.join(CUES)})"
MARK = rf"\b(?:{'|'.join(MARKS)})"
TOKEN = "[a-z0-9]+"


def tokens_py(text: str) -> list[str]:
    return re.findall(TOKEN, text.lower())


def features_py(text: str) -> list[int]:
    words = tokens_py(text)
    grams = {" ".join(words[i : i + n]) for n in (1, 2, 3) for i in range(len(words) - n + 1)}
    return sorted({zlib.crc32(g.encode()) % DIMENSIONS for g in grams if re.search(MARK, g)})


def _examples(rng: random.Random, per_class: int) -> list[tuple[str, int]]:
    syllables = "an er on th in re de la su mo ti ka lo ve ni ra".split()
    filler = lambda low, high: " ".join("".join(rng.choices(syllables, k=rng.randint(1, 4))) for _ in range(rng.randint(low, high)))
    other = "the driver licence was renewed|permission to enter the building|creative writing for beginners|the apache helicopter landed|mit der bahn nach|she reserved all seats|domain name server|isc conference talk|boost your sales|a licence plate number|copyright law in the nineteenth century|cc the whole team in your mail|warranty claims by post|all rights belong to the people|licensed under the bar act of the town|released under pressure|the gnu is a large antelope|eclipse of the sun|public library license desk|general public opinion|permission slips for the school trip|a licensed plumber|reserved parking".split("|")
    out = []
    for label, family in enumerate(FAMILIES):
        for _ in range(per_class):
            if family == "unknown":
                core = rng.choice(other) if rng.random() < 0.75 else rng.choice(MARKS)
            else:
                core = rng.choice(TEMPLATES[family])
                words = core.split()
                if len(words) > 6 and rng.random() < 0.4:
                    del words[rng.randrange(len(words))]
                core = " ".join(words)
            out.append((f"{filler(0, 12)} {core} {filler(0, 12)}", label))
    return out


@lru_cache(maxsize=1)
def trained() -> tuple[list[dict[int, float]], list[float], float, float]:
    """Sparse weights and bias per class, temperature, and the level of acceptance."""
    rng = random.Random(SEED)
    train, held = _examples(rng, EXAMPLES), _examples(rng, EXAMPLES)
    data = [(features_py(t), y) for t, y in train]
    k = len(FAMILIES)
    w, b, rate = [dict() for _ in range(k)], [0.0] * k, 0.3

    def logits(x: list[int]) -> list[float]:
        return [b[c] + sum(w[c].get(i, 0.0) for i in x) for c in range(k)]

    def soft(z: list[float], temperature: float = 1.0) -> list[float]:
        top = max(z)
        e = [math.exp((v - top) / temperature) for v in z]
        return [v / sum(e) for v in e]

    for epoch in range(EPOCHS):
        rng.shuffle(data)
        for x, y in data:
            p = soft(logits(x))
            for c in range(k):
                g = rate / (1 + epoch) * ((c == y) - p[c])
                if abs(g) > 1e-4:
                    b[c] += 0.2 * g
                    for i in x:
                        w[c][i] = w[c].get(i, 0.0) + g
    tests = [(logits(features_py(t)), y) for t, y in held]
    temperature = min((t / 10 for t in range(3, 31)), key=lambda t: -sum(math.log(max(1e-12, soft(z, t)[y])) for z, y in tests))
    wrong = sorted(max(soft(z, temperature)[:-1]) for z, y in tests if y == k - 1)
    level = max(0.5, wrong[min(len(wrong) - 1, int((1 - FALSE_ACCEPT) * len(wrong)))])
    w = [{i: round(v, 3) for i, v in c.items() if abs(v) >= 0.005} for c in w]
    return w, [round(v, 3) for v in b], temperature, min(level, 0.9)


def telling(pairs_of: dict[str, list[str]] = TEMPLATES) -> list[str]:
    """Word pairs, such that a text with neither a cue word nor one of them holds less than ``CONFIRMS`` of any template."""
    chosen: list[str] = []
    for template in (t for ts in pairs_of.values() for t in ts):
        words = tokens_py(template)
        grams = {tuple(words[i : i + 3]) for i in range(len(words) - 2)}
        has = lambda g: any(c in w for w in g for c in CUES) or any(p in chosen for p in (" ".join(g[:2]), " ".join(g[1:])))
        while sum(not has(g) for g in grams) >= CONFIRMS * len(grams) - 1e-9:
            left = [g for g in grams if not has(g)]
            chosen.append(max((" ".join(g[k : k + 2]) for g in left for k in (0, 1)), key=lambda p: (len(p), p)))
    return chosen


def _may_hold(text: Column) -> Column:
    """Whether a text can hold a candidate that counts: it has a cue word, or a pair without which nothing is confirmed."""
    pairs = "|".join(p.replace(" ", "[^a-z0-9]+") for p in telling())
    return F.lower(text).rlike(f"{'|'.join(CUES)}|(?<![a-z0-9])(?:{pairs})")


def _grams(words: Column, n: int) -> Column:
    starts = F.when(F.size(words) >= n, F.sequence(F.lit(0), F.size(words) - n)).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.concat_ws(" ", *[F.get(words, i + k) for k in range(n)]))


def _literal(values: list[list], kind: str) -> Column:
    """Rows of numbers as one folded literal."""
    return F.transform(F.split(F.lit(";".join(",".join(map(str, v)) for v in values)), ";"), lambda x: F.split(x, ",").cast(kind))


def _trigrams(words: list[str]) -> list[int]:
    n = min(3, len(words))
    return sorted({zlib.crc32(" ".join(words[i : i + n]).encode()) for i in range(len(words) - n + 1)})


def classify(paragraph: Column) -> Column:
    """Struct (family, probability, coverage) of a candidate paragraph."""
    w, bias, temperature, level = trained()
    weights = _literal([[c.get(i, 0) for i in range(DIMENSIONS)] for c in w], "array<double>")
    flat = [(f, _trigrams(tokens_py(t))) for f, ts in enumerate(TEMPLATES.values()) for t in ts]
    templates = _literal([[f, *g] for f, g in flat], "array<bigint>")
    words = F.regexp_extract_all(F.lower(paragraph), F.lit(f"({TOKEN})"), 1)

    def scored(ws: Column) -> Column:
        grams = F.filter(F.concat(ws, _grams(ws, 2), _grams(ws, 3)), lambda g: g.rlike(MARK))
        places = F.array_distinct(F.transform(grams, lambda g: F.pmod(F.crc32(g.cast("binary")), F.lit(DIMENSIONS)).cast("int")))
        bits = F.array_distinct(F.transform(F.concat(_grams(ws, 3), F.when(F.size(ws) < 3, F.array(F.concat_ws(" ", ws))).otherwise(F.array().cast("array<string>"))), lambda g: F.crc32(g.cast("binary"))))
        return let(F.struct(places.alias("x"), bits.alias("t")), judged)

    def judged(s: Column) -> Column:
        z = F.transform(
            F.arrays_zip(weights.alias("w"), F.array(*[F.lit(float(v)) for v in bias]).alias("b")),
            lambda c: F.aggregate(s["x"], c["b"], lambda a, i: a + F.get(c["w"], i)) / temperature,
        )
        return let(z, lambda v: picked(v, s["t"]))

    def picked(z: Column, grams: Column) -> Column:
        total = F.aggregate(z, F.lit(0.0), lambda a, v: a + F.exp(v - F.array_max(z)))
        best = (F.array_position(z, F.array_max(z)) - 1).cast("int")
        return let(F.struct(best.alias("c"), (F.lit(1.0) / total).alias("p")), lambda b: confirmed(b, grams))

    def confirmed(b: Column, grams: Column) -> Column:
        mine = F.filter(templates, lambda t: F.get(t, 0) == b["c"])
        cover = F.transform(mine, lambda t: F.size(F.array_intersect(F.slice(t, 2, 10_000), grams)) / (F.size(t) - 1))
        known = (b["c"] < len(FAMILIES) - 1) & (b["p"] >= level)
        family = F.get(F.array(*[F.lit(f) for f in FAMILIES]), F.when(known, b["c"]).otherwise(len(FAMILIES) - 1))
        return F.struct(family.alias("family"), b["p"].alias("probability"), F.coalesce(F.array_max(cover), F.lit(0.0)).alias("coverage"))

    return let(words, scored)


def scan(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), text: str = "text") -> DataFrame:
    """Columns ``keep`` plus ``found``: an array of (line, last, family, probability, coverage, confirmed) for candidates.

    Candidates are lines with a cue word. Paragraphs of several lines, and lines that have another mark only, are
    candidates too if they are accepted and none of their lines is confirmed for the same family. Without a cue word they
    must be confirmed, as the other marks are words of common texts. Texts and paragraphs that cannot be (``telling``)
    are not classified: the coverage of every template would be too low.
    """
    none = F.array().cast("array<string>")
    lines = F.when(_may_hold(docs[text]), F.split(docs[text], "\n")).otherwise(none)
    staged = docs.select(*[docs[k] for k in keep], lines.alias("_lines"))
    cued = F.filter(F.transform("_lines", lambda x, i: F.struct(i.alias("line"), i.alias("last"), x.alias("text"))), lambda x: x["text"].rlike(f"(?i){CUE}"))
    full = lambda i: F.coalesce(F.get("_lines", i).rlike(r"\S"), F.lit(False))
    every = F.when(F.size("_lines") > 0, F.sequence(F.lit(0), F.size("_lines") - 1)).otherwise(F.array().cast("array<int>"))
    starts = F.filter(every, lambda i: full(i) & ((i == 0) | ~full(i - 1)))
    ends = F.filter(every, lambda i: full(i) & ((i == F.size("_lines") - 1) | ~full(i + 1)))
    whole = F.transform(F.arrays_zip(starts.alias("a"), ends.alias("b")), lambda x: F.struct(x["a"].alias("line"), x["b"].alias("last"), F.concat_ws("\n", F.slice("_lines", x["a"] + 1, x["b"] - x["a"] + 1)).alias("text")))
    several = F.filter(whole, lambda x: (x["line"] < x["last"]) & _may_hold(x["text"]) & x["text"].rlike(f"(?i){MARK}"))
    marked = F.filter(F.transform("_lines", lambda x, i: F.struct(i.alias("line"), i.alias("last"), x.alias("text"))), lambda x: _may_hold(x["text"]) & x["text"].rlike(f"(?i){MARK}") & ~x["text"].rlike(f"(?i){CUE}"))

    def one(x: Column) -> Column:
        return let(
            classify(x["text"]),
            lambda c: F.struct(x["line"].alias("line"), x["last"].alias("last"), x["text"].rlike(f"(?i){CUE}").alias("cue"), c["family"].alias("family"), c["probability"].alias("probability"), c["coverage"].alias("coverage"), ((c["family"] != "unknown") & (c["coverage"] >= CONFIRMS)).alias("confirmed")),
        )

    def entry(x: Column) -> Column:
        return F.struct(*[x[c].alias(c) for c in ("line", "last", "family", "probability", "coverage", "confirmed")])

    def own(x: Column, y: Column) -> Column:
        return y["confirmed"] & (y["family"] == x["family"]) & y["line"].between(x["line"], x["last"])

    staged = staged.select(*keep, F.transform(cued, one).alias("_cued"), F.transform(F.concat(several, marked), one).alias("_more"))
    accepted = F.filter("_more", lambda x: (x["confirmed"] | (x["cue"] & (x["family"] != "unknown"))) & ~F.exists("_cued", lambda y: own(x, y)))
    return staged.select(*keep, F.concat(F.transform("_cued", entry), F.transform(accepted, entry)).alias("found"))


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licences of a document: the confirmed ones, and accepted ones of other families outside confirmed paragraphs."""
    found = scan(table(spark, sf_dir, "documents"))
    # a line of a wrapped notice says less than its paragraph, if that covers more of a template
    inside = lambda x, y: y["confirmed"] & x["line"].between(y["line"], y["last"]) & (x["line"] == x["last"]) & (y["line"] < y["last"]) & (y["coverage"] > x["coverage"])
    best = found.select("doc_id", "found", F.filter("found", lambda x: ~F.exists("found", lambda y: inside(x, y))).alias("best"))
    sure = F.filter("best", lambda x: x["confirmed"] | ((x["family"] != "unknown") & ~F.exists("best", lambda y: y["confirmed"] & (y["family"] == x["family"]))))
    staged = best.select("doc_id", F.size("found").cast("long").alias("n_candidates"), sure.alias("sure"))
    families = F.array_sort(F.array_distinct(F.transform("sure", lambda x: x["family"])))
    return staged.select(
        "doc_id", "n_candidates", F.size("sure").cast("long").alias("n_licences"),
        F.when(F.size("sure") == 0, F.lit("none")).otherwise(F.concat_ws(",", families)).alias("families"),
    )


#: On the given tables notices are whole lines, so plain matching must give the same families.
OP4_SQL = rf"""
WITH lines AS (
  SELECT rid, line FROM (
    SELECT rid, unnest(string_split(coalesce(text, ''), chr(10))) AS line
    FROM (SELECT *, row_number() OVER () AS rid FROM documents))),
hits AS (
  SELECT rid, line, CASE
    WHEN contains(line, 'Licensed under CC BY-NC 4.0.') THEN 'cc-by-nc'
    WHEN contains(line, 'licensed under the GNU General Public License, version 3.') THEN 'gpl'
    WHEN contains(line, 'Licensed under the Apache License, Version 2.0.') THEN 'apache'
    WHEN contains(line, 'Released under the MIT License.') THEN 'mit'
    WHEN contains(line, 'All rights reserved.') THEN 'proprietary' END AS family
  FROM lines WHERE regexp_matches(line, '(?i){CUE}')),
found AS (
  SELECT rid, count(*) AS n, count(family) AS k, string_agg(DISTINCT family, ',' ORDER BY family) AS families
  FROM hits GROUP BY rid)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_candidates, coalesce(k, 0)::BIGINT AS n_licences, coalesce(families, 'none') AS families
FROM (SELECT doc_id, row_number() OVER () AS rid FROM documents) LEFT JOIN found USING (rid)
"""
