"""License scans: TF-IDF cosine of licence passages to templates, then inheritance from ancestor directories.

The passages of a whole text that speak of licences (paragraph by paragraph, wherever they stand) are compared with
notice templates by the cosine of sparse TF-IDF vectors of words and word pairs. A file that has no licence of its own
takes that of the nearest directory above it that holds a licence file: the ancestors of the different directories,
not of the files, are joined to the directories with one.
"""

from __future__ import annotations

import math
import re
from collections import Counter, defaultdict

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphdigest.llm import common

#: fixed values: licence notices by identifier
TEMPLATES = {
    "Apache-2.0": ["Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0", "Apache License Version 2.0, January 2004"],
    "MIT": ["Released under the MIT License.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction", "The MIT License (MIT)"],
    "GPL-3.0": ["This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."],
    "GPL-2.0": ["This work is licensed under the GNU General Public License, version 2.", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version."],
    "LGPL-3.0": ["Licensed under the GNU Lesser General Public License, version 3."],
    "AGPL-3.0": ["Licensed under the GNU Affero General Public License, version 3."],
    "BSD-3-Clause": ["Released under the BSD 3-Clause License.", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."],
    "CC-BY-4.0": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."],
    "CC0-1.0": ["Dedicated to the public domain under CC0 1.0 Universal."],
    "Unlicense": ["This is free and unencumbered software released into the public domain."],
    "proprietary": ["All rights reserved."],
}
TRIGGER = re.compile(r"(?i)licen[cs]|copyright|©|all rights reserved|public domain|permission is hereby granted|redistribut")
TOKEN = re.compile(r"[^\W_]+(?:\.\d+)*")
#: Cosine that makes a match, share of a text's words in matching passages that makes it a licence file.
LEAST_COSINE, FILE_SHARE = 0.6, 0.5
FILE_NAME = r"(?i)(?:^|/)(?:licen[cs]e|copying|unlicense|notice)(?:[.\-][^/]*)?$"


def terms(text: str) -> Counter:
    words = TOKEN.findall(text.lower())
    return Counter([*words, *zip(words, words[1:])])


class Templates:
    """Inverted lists of the templates' normalised TF-IDF vectors. Terms that no template has count in the length of a
    passage's vector as the rarest ones do."""

    def __init__(self, templates: dict[str, list[str]]):
        vectors = [(name, terms(t)) for name, texts in sorted(templates.items()) for t in texts]
        df = Counter(t for _, v in vectors for t in v)
        self.idf = {t: 1 + math.log((1 + len(vectors)) / (1 + n)) for t, n in df.items()}
        self.rarest = 1 + math.log(1 + len(vectors))
        self.names = [name for name, _ in vectors]
        self.lists: dict = defaultdict(list)
        for i, (_, v) in enumerate(vectors):
            length = math.sqrt(sum(self._weight(t, n) ** 2 for t, n in v.items()))
            for t, n in v.items():
                self.lists[t].append((i, self._weight(t, n) / length))

    def _weight(self, term, n: int) -> float:
        return (1 + math.log(n)) * self.idf.get(term, self.rarest)

    def best(self, passage: str) -> tuple[str | None, float]:
        """Name and cosine of the nearest template; of equal ones, the first by name."""
        v, dots = terms(passage), defaultdict(float)
        length = math.sqrt(sum(self._weight(t, n) ** 2 for t, n in v.items()))
        for t, n in v.items():
            for i, w in self.lists.get(t, ()):
                dots[i] += w * self._weight(t, n)
        if not dots:
            return None, 0.0
        i = min(dots, key=lambda i: (-round(dots[i] / length, 9), self.names[i]))
        return self.names[i], dots[i] / length


def passages(text: str):
    """Lines that speak of licences, alone and with the lines of their paragraph up to the next such line."""
    for paragraph in re.split(r"\n[ \t\r]*\n", text):
        if not TRIGGER.search(paragraph):
            continue
        lines = paragraph.split("\n")
        hits = [i for i, x in enumerate(lines) if TRIGGER.search(x)]
        for i, nxt in zip(hits, [*hits[1:], len(lines)]):
            for sentence in re.split(r"(?<=[.;!?])\s+", lines[i]):
                if TRIGGER.search(sentence):
                    yield sentence
            if nxt > i + 1:
                yield "\n".join(lines[i:nxt])
        if len(lines) > 1:
            yield paragraph


class Scanner:
    def __init__(self, templates: dict[str, list[str]]):
        self.templates = Templates(templates)
        self.known = common.Memo(self.templates.best, 50_000)

    def __call__(self, text: str | None) -> tuple[str | None, float, float]:
        """Licence (null below the least cosine), its cosine, and the share of the text's words in its best passage."""
        best = (0.0, "", 0)
        if text and TRIGGER.search(text):
            for p in passages(text):
                name, cosine = self.known[p] if len(p) < 2000 else self.templates.best(p)
                if name is not None and (-cosine, name) < (-best[0], best[1] or "~"):
                    best = (cosine, name, len(p.split()))
        if best[0] < LEAST_COSINE:
            return None, best[0], 0.0
        return best[1], best[0], best[2] / max(1, len(text.split()))


def scan_files(files: DataFrame, key: str, path: Column, text: str, templates: dict[str, list[str]] | None = None) -> DataFrame:
    """k, path, own, cosine, share: each file's own licence."""
    kind = files.schema[key].dataType.simpleString()
    templates = templates or TEMPLATES

    def scanned(batches):
        scan = Scanner(templates)
        for part, texts in common.slices(batches, "t"):
            own, cosine, share = zip(*map(scan, texts))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(own, pa.string()), pa.array(cosine, pa.float64()), pa.array(share, pa.float64())], names=["k", "path", "own", "cosine", "share"])

    picked = files.select(F.col(key).alias("k"), path.cast("string").alias("path"), F.col(text).alias("t"))
    return picked.mapInArrow(scanned, f"k {kind}, path string, own string, cosine double, share double")


def folder_of(path: Column) -> Column:
    """The directory of a path; of a name alone, the root, which is empty."""
    return F.regexp_replace(path, r"/?[^/]*$", "")


def ancestors(folder: Column) -> Column:
    """(depth, folder) of a directory and all above it, the root with depth 0."""
    parts = F.filter(F.split(folder, "/"), lambda x: x != "")
    return F.transform(F.sequence(F.lit(0), F.size(parts)), lambda i: F.struct(i.alias("depth"), F.array_join(F.slice(parts, 1, i), "/").alias("folder")))


def inherit(scanned: DataFrame, named: bool = True) -> DataFrame:
    """``scanned`` with license, origin ("own", "directory" or null) and from_folder. Licence files are told by their
    name, or, where files aren't ``named``, by being mostly a notice."""
    rows = scanned.withColumn("folder", F.array_join(F.filter(F.split(folder_of(F.col("path")), "/"), lambda x: x != ""), "/"))
    is_file = F.col("path").rlike(FILE_NAME) if named else F.col("share") >= FILE_SHARE
    holding = rows.where(F.col("own").isNotNull() & is_file).groupBy("folder", "own").agg(F.max(F.round("cosine", 9)).alias("c"))
    holding = common.durable(holding.groupBy(F.col("folder").alias("hf")).agg(F.min(F.struct((-F.col("c")).alias("c"), F.col("own"))).alias("b")).select("hf", F.col("b.own").alias("license")))
    open_ = rows.where(F.col("own").isNull() & F.col("path").isNotNull()).select("folder").distinct()
    up = open_.select(F.col("folder").alias("f"), F.inline(ancestors(F.col("folder"))))
    near = up.join(common.sized(holding), F.col("folder") == F.col("hf")).groupBy("f").agg(F.max(F.struct("depth", "hf", "license")).alias("n"))
    near = common.durable(near.select("f", F.col("n.hf").alias("from_folder"), F.col("n.license").alias("inherited")))
    out = rows.join(common.sized(near), F.col("own").isNull() & (F.col("folder") == F.col("f")), "left")
    origin = F.when(F.col("own").isNotNull(), "own").when(F.col("inherited").isNotNull(), "directory")
    return out.withColumn("license", F.coalesce("own", "inherited")).withColumn("origin", origin)


def scan_licenses(files: DataFrame, key: str = "doc_id", path: Column | None = None, text: str = "text", templates: dict[str, list[str]] | None = None) -> DataFrame:
    """One row a row of ``files``: key, path, own, cosine, license, origin, from_folder.

    Without a path, documents are files named by their key in a folder of their language in one of their source. A
    null text has no licence of its own, a null path no directory; a licence file is one by its name, or,
    of documents, by being mostly a notice; of several in a directory the nearest to its template counts, then the first by name; repeated
    rows are judged alike; an empty table gives no rows; other columns aren't read.
    """
    named = path is not None
    if not named:
        path = F.concat_ws("/", F.coalesce("source", F.lit("_")), F.coalesce("lang", F.lit("_")), F.concat(F.col(key).cast("string"), F.lit(".txt")))
    scanned = common.durable(scan_files(files, key, path, text, templates))
    return inherit(scanned, named).select(F.col("k").alias(key), "path", "own", "cosine", "license", "origin", "from_folder")
