"""License scans, native: sparse TF-IDF cosine to templates, then inheritance from the nearest ancestor directory.

Units of a text are its lines, and sentences within them; where a file's name says that it is a licence file, the whole text is
one more. Each licence has its short statement and its SPDX line as templates. A unit and a template are sparse vectors of words, weighted by count and by rarity among the templates (the
statistics cover the whole template set, which is a bounded parameter; a word of no template has the greatest rarity; stop
words count nowhere). The
best template with cosine >= THRESHOLD is a file's licence.

A prefilter keeps the join small and loses nothing: by Cauchy's inequality a unit that shares only words of total weight
under THRESHOLD of a template's norm stays under THRESHOLD, so a unit must hold one of the remaining words. They are one
pattern, tried on whole texts first.

Directories resolve once each: the distinct directories of all files, their ancestors exploded (depth-bounded paths), joined
with the directories that have a licence file, deepest wins. Files then join their own directory only, so a root with
most of the files costs a row.

Defined results: null text or path is an empty one; ties go to the template first in name, then the path first in order;
repeated rows stay; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common

THRESHOLD = 0.6
WORD = r"[a-z0-9][a-z0-9.+-]*[a-z0-9]|[a-z0-9]"
#: Ends of units: line breaks, and marks of a sentence before white space.
UNIT_END = r"\n|(?<=[.;!?])[ \t]+"
LICENCE_FILE = r"(?i)(^|/)(licen[cs]e|copying|unlicense|notice)([.-][^/]*)?$"

#: Words without meaning for a licence; they count in no vector.
STOP = frozenset("a an and any are as at be by for from in is of on or that the this to use was which with without".split())

#: Short licence statements by name.
TEMPLATES = {
    "AGPL-3.0": "This program is licensed under the GNU Affero General Public License, version 3.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "CC0-1.0": "Dedicated to the public domain under CC0 1.0 Universal.",
    "GPL-2.0": "This work is licensed under the GNU General Public License, version 2.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "ISC": "Permission to use, copy, modify, and distribute this software for any purpose is hereby granted. ISC License.",
    "LGPL-3.0": "This library is licensed under the GNU Lesser General Public License, version 3.",
    "MIT": "Released under the MIT License.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "Proprietary": "Copyright. All rights reserved. Confidential and proprietary.",
}


def variants(templates: dict[str, str]) -> dict[str, str]:
    """The templates by `name/k`: a licence's statement, and the line that names it by its identifier."""
    return {f"{k}/0": t for k, t in templates.items()} | {f"{k}/1": f"SPDX-License-Identifier: {k}" for k in templates if k != "Proprietary"}


class Weights:
    """Template vectors, rarities, and the words of which a unit must hold one."""

    def __init__(self, templates: dict[str, str], threshold: float):
        counts = {k: Counter(w for w in re.findall(WORD, t.lower()) if w not in STOP) for k, t in variants(templates).items()}
        n, df = len(counts), Counter(w for c in counts.values() for w in c)
        self.idf = {w: math.log((1 + n) / (1 + d)) + 1 for w, d in df.items()}
        self.unknown = math.log(1 + n) + 1
        self.rows, self.key_words = [], set()
        for name, c in counts.items():
            vector = {w: k * self.idf[w] for w, k in c.items()}
            norm = math.sqrt(sum(x * x for x in vector.values()))
            self.rows += [(w, name, x / norm) for w, x in sorted(vector.items())]
            rest = norm * norm
            for w, x in sorted(vector.items(), key=lambda y: (-y[1], y[0])):
                if rest < threshold * threshold * norm * norm * 0.999:
                    break
                self.key_words.add(w)
                rest -= x * x

    def pattern(self) -> str:
        return r"(?<![a-z0-9])(" + "|".join(re.escape(w).replace(r"\-", "-") for w in sorted(self.key_words, key=lambda w: (-len(w), w))) + r")(?![a-z0-9])"


def scores(files: DataFrame, weights: Weights, threshold: float) -> DataFrame:
    """path, file_no, licence, score, is_file: the best template of each file that reaches the threshold."""
    spark = files.sparkSession
    is_file = F.col("path").rlike(LICENCE_FILE)
    low = F.lower("text")
    near = files.where(low.rlike(weights.pattern())).select("file_no", is_file.alias("is_file"), low.alias("text"))
    units = near.select("file_no", "is_file", F.posexplode(F.concat(F.when(F.col("is_file"), F.array("text")).otherwise(F.array().cast("array<string>")), F.split("text", UNIT_END))).alias("unit", "body"))
    units = units.where(F.col("body").rlike(weights.pattern()))
    words = units.select("file_no", "is_file", "unit", F.explode(F.regexp_extract_all("body", F.lit(f"({WORD})"), 1)).alias("word")).where(~F.col("word").isin(sorted(STOP)))
    counted = words.groupBy("file_no", "is_file", "unit", "word").agg(F.count("*").alias("n"))
    rarity = F.broadcast(spark.createDataFrame(sorted(weights.idf.items()), "word string, idf double"))
    weighed = counted.join(rarity, "word", "left").withColumn("x", F.col("n") * F.coalesce("idf", F.lit(weights.unknown)))
    vectors = weighed.groupBy("file_no", "is_file", "unit").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"), F.collect_list(F.when(F.col("idf").isNotNull(), F.struct("word", "x"))).alias("known"))
    table = F.broadcast(spark.createDataFrame(weights.rows, "word string, licence string, y double"))
    dots = vectors.select("file_no", "is_file", "unit", "norm", F.explode("known").alias("k")).join(table, F.col("k.word") == F.col("word"))
    cosines = dots.groupBy("file_no", "is_file", "unit", "licence").agg((F.sum(F.col("k.x") * F.col("y")) / F.first("norm")).alias("score"))
    best = F.min(F.struct((-F.round("score", 9)).alias("s"), F.substring_index("licence", "/", 1).alias("name")))
    return cosines.where(F.round("score", 9) >= threshold).groupBy("file_no", "is_file").agg(best.alias("b")).select("file_no", "is_file", F.col("b.name").alias("licence"), (-F.col("b.s")).alias("score"))


def directory(path: Column) -> Column:
    return F.when(F.instr(path, "/") > 0, F.regexp_replace(path, "/[^/]*$", "")).otherwise(F.lit(""))


def ancestors(directory_: Column) -> Column:
    """The directory and all above it, the root (empty) last."""
    parts = F.filter(F.split(directory_, "/"), lambda p: F.length(p) > 0)
    return F.transform(F.sequence(F.size(parts), F.lit(0), F.lit(-1)), lambda n: F.array_join(F.slice(parts, 1, n), "/"))


def scan(files: DataFrame, templates: dict[str, str] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """file_no, path, licence, score, origin (header, file, inherited, none), licence_dir."""
    weights = Weights(templates or TEMPLATES, threshold)
    files = files.select("file_no", F.coalesce("path", F.lit("")).alias("path"), F.coalesce("text", F.lit("")).alias("text"))
    found = common.cut(scores(files, weights, threshold))
    placed = files.select("file_no", "path", directory(F.col("path")).alias("dir"))
    with_own = placed.join(found, "file_no", "left")
    declared = with_own.where("is_file").groupBy("dir").agg(F.min(F.struct("path", "licence")).alias("d")).select("dir", F.col("d.licence").alias("dir_licence"))
    dirs = placed.select("dir").distinct()
    up = dirs.select("dir", F.posexplode(ancestors(F.col("dir"))).alias("steps", "above"))
    nearest = up.join(declared.withColumnRenamed("dir", "above"), "above").groupBy("dir").agg(F.min(F.struct("steps", "above", "dir_licence")).alias("n")).select("dir", "n.above", "n.dir_licence")
    all_ = with_own.join(nearest, "dir", "left")
    origin = F.when(F.col("licence").isNotNull(), F.when(F.col("is_file"), "file").otherwise("header")).when(F.col("dir_licence").isNotNull(), "inherited").otherwise("none")
    return all_.select("file_no", "path", F.coalesce("licence", "dir_licence").alias("licence"), F.round("score", 6).alias("score"), origin.alias("origin"), F.when(origin == "inherited", F.col("above")).alias("licence_dir"))


def document_path(doc_id: Column, source: Column) -> Column:
    """A place in a tree for each document: source, then two levels of folders by number. The first of a folder stands for its licence file."""
    high, low = F.floor(doc_id / 4096), F.floor(doc_id / 64) % 64
    return F.when(doc_id % 4096 == 0, F.concat_ws("/", source, high, F.lit("LICENSE"))).when(doc_id % 64 == 0, F.concat_ws("/", source, high, low, F.lit("LICENSE"))).otherwise(F.concat_ws("/", source, high, low, F.concat(doc_id, F.lit(".txt"))))


def contract(docs: DataFrame) -> DataFrame:
    files = docs.select(F.col("doc_id").alias("file_no"), document_path(F.col("doc_id"), F.lit("corpus")).alias("path"), "text")
    return scan(files).withColumnRenamed("file_no", "doc_id")
