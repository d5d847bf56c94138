"""License scans as an exact set-similarity join of text blocks with license templates (native).

A text is its ASCII-lower-cased words. A template of L words is looked for in blocks of ``2 * step`` words that start every ``step`` words, where step is the
smallest power of two, ``STEP`` at least, that is not below L - 1: every run of L words lies inside some block. A block contains a
template if it holds at least ``ceil(threshold * |template|)`` of the template's distinct words.

Template words are ordered by their frequency over the whole corpus, rare first. Blocks are reduced to template words in that order, and those that hold a
prefix word of some template are written down; they are few. The templates' prefix words (the first ``|template| - need + 1``) are a table
that is joined with the blocks' words (prefix filter); a pair goes on if the block is long enough (length filter) and
what follows the shared word on both sides leaves room for ``need`` common words (positional filter, which the first common word passes whenever
the template is contained). All three are lossless; what is left is verified on the sets.

Base phrases are templates of threshold 1; the blocks found are then searched for the consecutive words.

Defined cases: a null or empty text has no words and no labels; every row gives one row, repeated or not; an empty table gives an empty result; without
templates (``extra={}``) only base phrases are found.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsum.functions.text import ascii_lower
from graphsum.sources.scratch import Scratch

STEP = 32
THRESHOLD = 0.8
#: What separates words once A-Z is lower-cased.
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Phrases whose words must stand consecutively, and their labels.
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
#: Passages of well-known licenses, matched by containment; a label may have several.
TEMPLATES = {
    "mit": [
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files to deal in the software without restriction",
        "including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
        "in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    ],
    "apache-2.0": [
        "licensed under the apache license version 2 0 you may not use this file except in compliance with the license",
        "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied",
    ],
    "bsd": [
        "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
        "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
        "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission",
    ],
    "isc": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "zlib": "permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely subject to the following restrictions",
    "unlicense": "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software",
    "boost": "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this license",
    "cc0": "to the extent possible under law the author has waived all copyright and related or neighboring rights to this work",
    "cc-by": "this work is licensed under a creative commons attribution 4 0 international license",
    "cc-by-sa": "this work is licensed under a creative commons attribution sharealike international license",
    "cc-by-nc": "this work is licensed under a creative commons attribution noncommercial international license",
    "cc-by-nd": "this work is licensed under a creative commons attribution noderivatives international license",
    "mpl-2.0": "this source code form is subject to the terms of the mozilla public license v 2 0",
    "epl-2.0": "this program and the accompanying materials are made available under the terms of the eclipse public license 2 0",
    "gpl": [
        "you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
        "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose",
    ],
    "lgpl": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation",
    "agpl": "you should have received a copy of the gnu affero general public license along with this program",
    "artistic-2.0": "the intent is that the copyright holder maintains some artistic control over the development of that package while still keeping the package available as open source and free software",
    "ofl-1.1": "this font software is licensed under the sil open font license version 1 1",
    "wtfpl": "everyone is permitted to copy and distribute verbatim or modified copies of this license document and changing it is allowed as long as the name is changed",
    "proprietary": "no part of this publication may be reproduced distributed or transmitted in any form or by any means without the prior written permission of the publisher",
}


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), SEPARATORS, -1), "")


def step_of(words: int) -> int:
    """Distance of the blocks in which a template of so many words is looked for."""
    return max(STEP, 1 << max(0, words - 2).bit_length())


def templates(threshold: float = THRESHOLD, extra: dict[str, str | list[str]] | None = None) -> list[dict]:
    """Base phrases, and the passages of ``extra`` (label: passage or passages; ``TEMPLATES`` by default)."""
    out = [{"label": label, "base": True, "phrase": p.split(), "t": 1.0} for p, label in BASE.items()]
    for label, passages in (TEMPLATES if extra is None else extra).items():
        out += [{"label": label, "base": False, "phrase": p.split(), "t": threshold} for p in ([passages] if isinstance(passages, str) else passages) if p.split()]
    for t in out:
        t["words"] = list(dict.fromkeys(t["phrase"]))
        t["need"] = math.ceil(t["t"] * len(t["words"]) - 1e-9)
        t["step"] = step_of(len(t["phrase"]))
    return out


def word_order(words: DataFrame, vocabulary: list[str]) -> list[str]:
    """The vocabulary (fixed by the templates) by its document frequency over all rows of ``words`` (column ``w``), rare first."""
    held = words.select(F.explode(F.array_intersect(F.array(*map(F.lit, vocabulary)), "w")).alias("x"))
    counts = {r["x"]: r["n"] for r in held.groupBy("x").agg(F.count(F.lit(1)).alias("n")).collect()}
    return sorted(vocabulary, key=lambda x: (counts.get(x, 0), x))


def _strings(values: list[str]) -> Column:
    return F.array(*map(F.lit, values)) if values else F.array().cast("array<string>")


def scan(docs: DataFrame, threshold: float = THRESHOLD, extra: dict[str, str | list[str]] | None = None, scratch: Scratch | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Rows of ``docs`` (doc_id, text) under a number each: ``row, doc_id, n_words``; ``hits``: ``row, label, base, start, containment`` per block and template; ``places`` of
    base phrases: ``row, label, start``."""
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "licenses")
    ts = templates(threshold, extra)
    words = docs.select("doc_id", words_of(F.col("text")).alias("w"))
    rank = {x: i for i, x in enumerate(word_order(words, sorted({x for t in ts for x in t["words"]})))}
    for t in ts:
        t["words"].sort(key=rank.get)
        t["prefix"] = t["words"][: len(t["words"]) - t["need"] + 1]
    longest = max(len(t["phrase"]) for t in ts if t["base"])

    def vocabulary(some: list[dict], part: str) -> Column:
        return _strings(sorted({x for t in some for x in t[part]}, key=rank.get))

    def blocks(step: int) -> Column:
        mine = [t for t in ts if t["step"] == step]
        starts = F.sequence(F.lit(0), F.floor((F.size("w") - 1) / step).cast("int"))
        made = F.transform(starts, lambda i: F.struct(
            F.lit(step).alias("step"), (i * step).alias("start"), F.array_intersect(vocabulary(mine, "words"), F.slice("w", i * step + 1, 2 * step)).alias("held"),
            F.slice("w", i * step + 1, step + longest - 1).alias("near"),
        ))
        return F.filter(made, lambda b: F.arrays_overlap(b["held"], vocabulary(mine, "prefix")))

    some = F.arrays_overlap("w", vocabulary(ts, "prefix"))
    found = F.when(some, F.concat(*(blocks(step) for step in sorted({t["step"] for t in ts}))))
    rows = scratch.save(words.select(F.monotonically_increasing_id().alias("row"), "doc_id", F.size("w").cast("long").alias("n_words"), found.alias("blocks")), "rows")

    index = [(x, i + 1, t["label"], t["base"], t["step"], t["need"], t["words"], t["phrase"]) for t in ts for i, x in enumerate(t["prefix"])]
    prefixes = spark.createDataFrame(index, "word string, place int, label string, base boolean, step int, need int, words array<string>, phrase array<string>")
    held = rows.select("row", F.explode("blocks").alias("b")).select("row", "b.*", F.posexplode("b.held").alias("at", "word"))
    room = F.least(F.size("held") - F.col("at"), F.size("words") - F.col("place") + 1)
    common = F.size(F.array_intersect("words", "held"))
    pairs = held.join(prefixes, ["word", "step"]).where((F.size("held") >= F.col("need")) & (room >= F.col("need"))).withColumn("common", common).where("common >= need")
    pairs = scratch.save(pairs.select("row", "label", "base", "start", "step", "phrase", "near", (F.col("common") / F.size("words")).alias("containment")).dropDuplicates(["row", "label", "start", "phrase"]), "pairs")
    standing = F.filter(F.sequence(F.lit(0), F.col("step") - 1), lambda i: F.slice("near", i + 1, F.size("phrase")) == F.col("phrase"))
    places = pairs.where("base").select("row", "label", "start", F.explode(standing).alias("i")).select("row", "label", (F.col("start") + F.col("i")).alias("start"))
    return rows.drop("blocks"), pairs.select("row", "label", "base", "start", "containment"), places


def license_scan(docs: DataFrame, **options) -> DataFrame:
    """Per row: ``doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score``; score is the largest containment of a label that holds."""
    rows, hits, places = scan(docs.select("doc_id", "text"), **options)
    at = F.col("start").cast("long")
    base = places.groupBy("row").agg(F.count(F.lit(1)).alias("n_base"), F.min(at).alias("first_word"), F.max(at).alias("last_word"), F.collect_set("label").alias("base"))
    own = hits.where("not base").groupBy("row").agg(F.collect_set("label").alias("own"), F.max("containment").alias("best"))
    none = F.array().cast("array<string>")
    joined = lambda *sets: F.array_join(F.array_sort(F.array_distinct(F.concat(*(F.coalesce(s, none) for s in sets)))), ",")
    score = F.when(F.col("n_base") > 0, F.lit(1.0)).otherwise(F.coalesce("best", F.lit(0.0)))
    return rows.join(base, "row", "left").join(own, "row", "left").select(
        "doc_id", "n_words", F.coalesce("n_base", F.lit(0).cast("long")).alias("n_base"), "first_word", "last_word",
        joined("base").alias("base_labels"), joined("base", "own").alias("labels"), score.alias("score"),
    )
