"""Licence scan by sparse TF-IDF cosine, then inheritance from the nearest ancestor directory (operator 6).

A file declares a licence if a part of it is close enough to a template: cosine of TF-IDF vectors over words and word pairs.  Parts are
its lines (alone and joined with up to two neighbours, as notices wrap), its paragraphs, and the whole file; templates are short notices, SPDX
tags and whole licence texts.  Document frequencies are counted over all files; a term outside the templates counts half the largest weight.
A part cannot reach the threshold without a word from the *heavy* set of some template (the rest of the template's squared weight is too
small), so parts without one are not scored; nothing is lost by that, whatever the threshold.  An SPDX tag must also name its licence; "all rights reserved"
counts only where no other template does.

A directory's licence is the one most of its declaring files name (ties: higher score, then name).  A file without a notice of its own inherits from the nearest
directory on its path that has one: paths are exploded into their ancestors and joined with the directory table.

Definitions: null text declares nothing; a null path has no directory, so nothing is inherited; repeated rows are judged alike; empty
input gives an empty result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, pick, slices, stage
from .decontaminate import folded

# Public notices and licence texts, several wordings each.
TEMPLATES: dict[str, list[str]] = {
    "Apache-2.0": [
        "Licensed under the Apache License, Version 2.0",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
        "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/",
    ],
    "MIT": [
        "Released under the MIT License",
        "This project is licensed under the MIT License",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
        "MIT License Copyright (c) Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    ],
    "ISC": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."],
    "GPL-3.0": [
        "This work is licensed under the GNU General Public License, version 3",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License, either version 3 of the License, or any later version",
        "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007",
    ],
    "GPL-2.0": [
        "This work is licensed under the GNU General Public License, version 2",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License, version 2 of the License",
        "GNU GENERAL PUBLIC LICENSE Version 2, June 1991",
    ],
    "LGPL-3.0": ["Licensed under the GNU Lesser General Public License, version 3", "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007"],
    "BSD-3-Clause": [
        "Licensed under the BSD 3-Clause License",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ],
    "BSD-2-Clause": ["Licensed under the BSD 2-Clause License"],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0", "Mozilla Public License Version 2.0"],
    "Unlicense": ["This is free and unencumbered software released into the public domain."],
    "CC-BY-4.0": ["Licensed under CC BY 4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"],
    "CC0-1.0": ["Released under CC0 1.0", "To the extent possible under law, the author has dedicated all copyright to the public domain under CC0 1.0 Universal"],
    "Proprietary": ["All rights reserved", "Copyright. All rights reserved. Unauthorized copying of this file is strictly prohibited"],
}
LAST_RESORT = "Proprietary"


def terms(line: bytes) -> list[bytes]:
    """Words and neighbouring word pairs, folded."""
    words = folded(line).split()
    return words + [a + b" " + b for a, b in zip(words[:-1], words[1:], strict=True)]


def parts(text: bytes, wanted) -> list[bytes]:
    """The parts of a file that hold a word for which ``wanted`` is true: line windows, paragraphs, the whole."""
    lines = text.split(b"\n")
    hit = [wanted(line) for line in lines]
    if not any(hit):
        return []
    out = {text: None}
    begin = 0
    for i, line in enumerate([*lines, b""]):
        if i < len(lines) and hit[i]:
            for first, stop in ((i, i + 1), (i, i + 2), (i - 1, i + 1), (i - 1, i + 2), (i, i + 3), (i - 2, i + 1)):
                out[b" ".join(lines[max(first, 0) : stop])] = None
        if i == len(lines) or not line.strip():
            if any(hit[begin:i]):
                out[b" ".join(lines[begin:i])] = None
            begin = i + 1
    return list(out)


class TemplateSpace:
    """Template vectors over their own terms; everything else of a part only adds to its length."""

    def __init__(self, templates: dict[str, list[str]] = TEMPLATES, tags: bool = True):
        rows = [(n, t.encode(), b"") for n, some in templates.items() for t in some]
        rows += [(n, f"SPDX-License-Identifier: {n}".encode(), folded(n.encode()).strip()) for n in templates if tags and n != LAST_RESORT]
        self.names = [n for n, _, _ in rows]
        self.needs = [b" " + need + b" " if need else b"" for _, _, need in rows]
        self.sources = [terms(t) for _, t, _ in rows]
        self.vocabulary = {t: i for i, t in enumerate(sorted({x for s in self.sources for x in s}))}

    def weigh(self, frequency: dict[bytes, int], n_files: int, threshold: float) -> TemplateSpace:
        """idf over all files; a term no file has gets the largest weight."""
        self.threshold = threshold
        self.other = (math.log1p(n_files) + 1.0) / 2
        self.idf = np.array([math.log((1 + n_files) / (1 + frequency.get(t, 0))) + 1.0 for t in self.vocabulary])
        self.matrix = np.zeros((len(self.sources), len(self.vocabulary)))
        for row, source in zip(self.matrix, self.sources, strict=True):
            for t in source:
                row[self.vocabulary[t]] += self.idf[self.vocabulary[t]]
        self.matrix /= np.linalg.norm(self.matrix, axis=1, keepdims=True)
        names = list(self.vocabulary)
        heavy = set()
        for row in self.matrix:
            # by Cauchy and Schwarz a part that shares only ``rest`` with the template scores at most the root of its squared weights
            left = 1.0
            for at in sorted(np.flatnonzero(row).tolist(), key=lambda at: (-self.idf[at], names[at])):
                if left < (threshold - 1e-9) ** 2:
                    break
                left -= row[at] ** 2
                heavy.add(max(names[at].split(b" "), key=lambda w: (self.idf[self.vocabulary[w]], w)))
        self.heavy = frozenset(heavy)
        return self

    def compare(self, part: bytes) -> tuple[float, str | None]:
        """(best cosine of at least the threshold, template's name) of a part, or (0, None)."""
        vector, outside = np.zeros(len(self.vocabulary)), 0
        for t in terms(part):
            at = self.vocabulary.get(t)
            if at is None:
                outside += 1
            else:
                vector[at] += self.idf[at]
        length = math.sqrt(float(vector @ vector) + outside * self.other * self.other)
        if length == 0:
            return 0.0, None
        scores = np.round(self.matrix @ vector / length, 9)
        words = None
        for at in sorted(np.flatnonzero(scores >= self.threshold).tolist(), key=lambda at: (self.names[at] == LAST_RESORT, -scores[at], self.names[at])):
            if self.needs[at]:
                words = b" " + b" ".join(folded(part).split()) + b" " if words is None else words
                if self.needs[at] not in words:
                    continue
            return float(scores[at]), self.names[at]
        return 0.0, None

    def scan(self, text: bytes) -> tuple[float, str | None]:
        """Best part of a text."""
        if self.heavy.isdisjoint(folded(text).split()):
            return 0.0, None
        found = [self.compare(part) for part in parts(text, lambda line: not self.heavy.isdisjoint(folded(line).split()))]
        return min(found, key=lambda x: (x[1] is None, x[1] == LAST_RESORT, -x[0], x[1] or ""), default=(0.0, None))


_DF = pa.schema([("term", pa.binary()), ("files", pa.int64())])
_OWN = pa.schema([("doc_id", pa.int64()), ("path", pa.string()), ("license", pa.string()), ("score", pa.float64())])


def _frequencies(space: TemplateSpace):
    singles = frozenset(t for t in space.vocabulary if b" " not in t)

    def run(it):
        total, n = {}, 0
        for batch in slices(it):
            for text in batch.column("text").to_pylist():
                n += 1
                words = folded(text).split()
                found = singles.intersection(words)
                if found:
                    pairs = {a + b" " + b for a, b in zip(words[:-1], words[1:], strict=True) if a in found and b in found}
                    for t in [*found, *(p for p in pairs if p in space.vocabulary)]:
                        total[t] = total.get(t, 0) + 1
        total[b""] = n
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.binary()), pa.array(list(total.values()), pa.int64())], schema=_DF)

    return run


def _scan(space: TemplateSpace):
    def run(it):
        put = arrow_rows(_OWN)
        for batch in slices(it):
            for doc_id, path, text in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "path", "text")), strict=True):
                score, name = space.scan(text or b"")
                yield from put((doc_id, path, name, None if name is None else score), 128)
        yield from put(None)

    return run


def declared(files: DataFrame, threshold: float = 0.75, templates: dict[str, list[str]] = TEMPLATES, id_col: str = "doc_id", path_col: str = "path", text_col: str = "text") -> DataFrame:
    """(doc_id, path, license, score): each file's own licence, null where it declares none."""
    rows = pick(files, doc_id=id_col, path=path_col, text=text_col).withColumn("text", F.col("text").cast("binary"))
    space = TemplateSpace(templates)
    # one row for each term of the templates
    counted = {bytes(r.term): r.files for r in rows.select("text").mapInArrow(_frequencies(space), "term binary, files bigint").groupBy("term").agg(F.sum("files").alias("files")).toLocalIterator()}
    n = counted.pop(b"", 0)
    return rows.mapInArrow(_scan(space.weigh(counted, n, threshold)), "doc_id bigint, path string, license string, score double")


def parent(path: Column) -> Column:
    """Directory of a path; the empty string is the root."""
    return F.when(F.instr(path, "/") > 0, F.regexp_replace(path, r"/[^/]*$", "")).when(path.isNotNull(), F.lit(""))


def ancestors(directory: Column) -> Column:
    """All directories from the root ('') to the given one, as (depth, name)."""
    parts = F.when(directory == "", F.array().cast("array<string>")).otherwise(F.split(directory, "/"))
    return F.transform(F.sequence(F.lit(0), F.size(parts)), lambda n: F.struct(n.alias("depth"), F.array_join(F.slice(parts, F.lit(1), n), "/").alias("name")))


def inherit(own: DataFrame) -> DataFrame:
    """Adds effective_license and inherited_from (a directory; null for a file's own notice).

    Directories are few beside files: ancestors are exploded for distinct directories only, the deepest licensed one is found for
    each, and files meet their directory once.
    """
    placed = own.withColumn("directory", parent(F.col("path")))
    votes = placed.where("license IS NOT NULL AND directory IS NOT NULL").groupBy("directory", "license").agg(F.count("*").alias("n"), F.max("score").alias("top"))
    chosen = votes.groupBy("directory").agg(F.max(F.struct("n", "top", "license")).alias("best")).select(F.col("directory").alias("name"), F.col("best.license").alias("given"))
    chain = placed.where("directory IS NOT NULL").select("directory").distinct().select("directory", F.explode(ancestors(F.col("directory"))).alias("up")).select("directory", "up.depth", "up.name")
    nearest = chain.join(chosen, "name").groupBy("directory").agg(F.max(F.struct("depth", "name", "given")).alias("found")).select("directory", F.col("found.name").alias("source"), F.col("found.given").alias("given"))
    # stored, so that the last join has plain exchanges on both sides and a large directory can be split
    nearest = stage(nearest, "directories")
    out = placed.join(nearest, "directory", "left")
    return out.select("doc_id", "path", "license", "score", F.coalesce("license", "given").alias("effective_license"), F.when(F.col("license").isNull() & F.col("given").isNotNull(), F.col("source")).alias("inherited_from"))


def scan(files: DataFrame, threshold: float = 0.75, **columns) -> DataFrame:
    return inherit(stage(declared(files, threshold, **columns), "licenses"))
