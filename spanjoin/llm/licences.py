"""Licence scans: TF-IDF cosine of lines to licence templates, then inheritance by directory.

How many files hold each word is counted over all files: word by word for the templates' words, in ``BUCKETS`` hashed
buckets for all others. Every word has a positive weight, however common it is. Files are scored against each template
in sparse TF-IDF space, line by line and over runs of lines that are mostly templates' words, so that a wrapped notice
counts as one; words outside the templates lengthen a line's vector. The best score at ``similar`` or more names the
file's own licence (the first name among equals). A line's cosine to a template is at most the norm of the template's
part that the line holds, so files and lines below ``similar`` by that bound are skipped without loss. A file that is little
more than such lines is a licence file and speaks for its directory. A file without a licence of its own takes that of
the nearest ancestor directory with a licence file: each distinct directory's ancestors meet the licence files in a join
on the path, and the deepest one counts (in one directory, the highest score, then the first name).

Rows: a null text has no licence; a null path lies in the root directory ``''``. Repeated rows each get a row.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

# Names and notices of public licences.
TEMPLATES = {
    "Apache-2.0": ("Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License."),
    "BSD-3-Clause": ("Use of this source code is governed by a BSD-style license.", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met."),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License.",),
    "GPL-3.0": ("This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License."),
    "MIT": ("Released under the MIT License.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files."),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",),
}
SIMILAR = 0.5
FILE_SHARE = 0.5
BUCKETS = 1 << 16
#: Anything but ASCII letters and digits parts words; bytes of other letters stay, and so never equal a template's word.
_BLANKS = bytes(b if b >= 128 or chr(b).isalnum() else 32 for b in range(256))


def words_of(text: bytes) -> list[bytes]:
    return text.lower().translate(_BLANKS).split()


def bucket_of(word: bytes) -> int:
    return zlib.crc32(word) % BUCKETS


class Templates:
    def __init__(self, templates: dict[str, tuple[str, ...]], files_with: dict[bytes, int], files: int, others: np.ndarray | None = None) -> None:
        """``files_with``: files that hold each template word; ``others``: and those that hold a word of each bucket."""
        self.idf = {w: 1 + math.log((1 + files) / (1 + files_with.get(w, 0))) for w in vocabulary(templates)}
        self.rest = 1 + np.log((1 + files) / (1 + (np.zeros(BUCKETS) if others is None else others)))
        self.names, self.vectors, self.longest = [], [], 1
        for name in sorted(templates):
            for text in templates[name]:
                if words := words_of(text.encode()):
                    self.names.append(name)
                    self.vectors.append(self.vector(Counter(words)))
                    self.longest = max(self.longest, len(words))
        self.where: dict[bytes, list[tuple[int, float]]] = {}
        for i, vector in enumerate(self.vectors):
            for w, x in vector.items():
                self.where.setdefault(w, []).append((i, x))
        self.known = set(self.idf)

    def weight(self, word: bytes) -> float:
        found = self.idf.get(word)
        return float(self.rest[bucket_of(word)]) if found is None else found

    def vector(self, words: Counter) -> dict[bytes, float]:
        found = {w: n * self.weight(w) for w, n in words.items()}
        norm = math.sqrt(sum(x * x for x in found.values()))
        return {w: x / norm for w, x in found.items()}

    def possible(self, words: set[bytes], similar: float) -> bool:
        """Whether a line of some of the words could be ``similar`` to a template."""
        held = [0.0] * len(self.names)
        for w in self.known & words:
            for i, x in self.where[w]:
                held[i] += x * x
        return max(held, default=0.0) >= similar * similar - 1e-9

    def score(self, words: Counter) -> tuple[str | None, float]:
        """The nearest template's licence and its cosine."""
        scores = [0.0] * len(self.names)
        for w, x in self.vector(words).items():
            for i, y in self.where.get(w, ()):
                scores[i] += x * y
        if not scores or not (top := max(scores)):
            return None, 0.0
        return self.names[scores.index(top)], min(1.0, top)

    def file(self, text: bytes, similar: float = SIMILAR) -> tuple[str | None, float, bool]:
        """Licence, score, and whether the file holds little else."""
        if not self.possible(set(words_of(text)), similar):
            return None, 0.0, False
        lines = [Counter(words_of(x)) for x in text.split(b"\n")]
        sizes = [x.total() for x in lines]
        mostly = [n and 2 * sum(c for w, c in x.items() if w in self.known) >= n for x, n in zip(lines, sizes, strict=True)]
        best, score, notice = None, 0.0, set()
        for i, line in enumerate(lines):
            run, held = Counter(), 0
            for j in range(i, len(lines)):
                run += lines[j]
                held += sizes[j]
                if j > i and not (mostly[i] and mostly[j] and held <= 2 * self.longest):
                    break
                if not sizes[j] or not self.possible(set(run), similar):
                    continue
                name, found = self.score(run)
                if found >= similar:
                    notice.update(range(i, j + 1))
                    if found > score:
                        best, score = name, found
        return best, score, bool(best) and sum(sizes[i] for i in notice) >= FILE_SHARE * sum(sizes)


def vocabulary(templates: dict[str, tuple[str, ...]]) -> set[bytes]:
    return {w for texts in templates.values() for text in texts for w in words_of(text.encode())}


def _statistics(files: DataFrame, templates: dict[str, tuple[str, ...]]) -> tuple[dict[bytes, int], int, np.ndarray]:
    """Files that hold each template word, files, and files that hold a word of each bucket; the driver gets no more than that."""
    words = sorted(vocabulary(templates))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, counts, others, n = set(words), Counter(), np.zeros(BUCKETS, np.int64), 0
        for batch in C.slices(batches):
            for text in C.raw_texts(batch):
                held = set(words_of(text))
                counts.update(known & held)
                if rest := held - known:
                    others[np.unique(np.fromiter(map(zlib.crc32, rest), np.int64, len(rest)) % BUCKETS)] += 1
                n += 1
        at = np.flatnonzero(others)
        names = ["", *[w.decode() for w in counts]]
        yield pa.RecordBatch.from_arrays([pa.array([*names, *[None] * len(at)], pa.string()), pa.array([*[-1] * len(names), *at.tolist()], pa.int32()), pa.array([n, *counts.values(), *others[at].tolist()], pa.int64())], ["word", "at", "n"])

    counts, others, n = {}, np.zeros(BUCKETS, np.int64), 0
    for x in C.map_arrow(files.select("text"), run, "word string, at int, n long").groupBy("word", "at").agg(F.sum("n").alias("n")).collect():
        if x.word is None:
            others[x["at"]] = x.n
        elif x.word:
            counts[x.word.encode()] = x.n
        else:
            n = x.n
    return counts, n, others


def scan(files: DataFrame, id_col: str = "doc_id", path_col: str = "path", text_col: str = "text", templates: dict[str, tuple[str, ...]] = TEMPLATES, similar: float = SIMILAR) -> DataFrame:
    """``id_col``, ``path``, ``own_licence``, ``score``, ``licence_file``, ``licence`` and ``inherited_from``, a directory or null."""
    rows = files.select(C.col(id_col).alias("id"), F.coalesce(C.col(path_col), F.lit("")).alias("path"), C.col(text_col).alias("text"))
    held = Templates(templates, *_statistics(rows, templates))
    shared = files.sparkSession.sparkContext.broadcast(held)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            found = [shared.value.file(x, similar) for x in C.raw_texts(batch)]
            cols = [pa.array([x[i] for x in found], k) for i, k in enumerate((pa.string(), pa.float64(), pa.bool_()))]
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("path"), *cols], ["id", "path", "own_licence", "score", "licence_file"])

    kind = rows.schema["id"].dataType.simpleString()
    own, _ = C.materialise(C.map_arrow(rows, run, f"id {kind}, path string, own_licence string, score double, licence_file boolean"), "licences")
    own = own.withColumn("dir", F.regexp_extract("path", r"^(.*)/[^/]*$", 1))
    speaks = own.where("licence_file").groupBy("dir").agg(F.min(F.struct((-F.col("score")).alias("s"), F.col("own_licence").alias("name"))).alias("best")).select(F.col("dir").alias("above"), F.col("best.name").alias("given"))
    dirs = own.select("dir").distinct()
    parts = F.split("dir", "/")
    above = dirs.select("dir", F.explode(F.transform(F.sequence(F.lit(0), F.size(parts)), lambda i: F.struct(i.alias("depth"), F.array_join(F.slice(parts, F.lit(1), i), "/").alias("above")))).alias("a")).select("dir", "a.depth", "a.above")
    nearest = above.join(speaks, "above").groupBy("dir").agg(F.max(F.struct("depth", "above", "given")).alias("near"))
    nearest, _ = C.materialise(nearest, "nearest")  # so that the join's sides are plain exchanges, whose hot directories Spark can split
    return own.join(nearest, "dir", "left").select(
        F.col("id").alias(id_col), "path", "own_licence", F.round("score", 9).alias("score"), "licence_file",
        F.coalesce("own_licence", "near.given").alias("licence"), F.when(F.col("own_licence").isNull(), F.col("near.above")).alias("inherited_from"),
    )


def op6_licence_scan(spark, sf_dir: str) -> DataFrame:
    """Documents as files: source, then a shelf for each hundred ids; every tenth lies in the source itself."""
    docs = C.table(spark, sf_dir, "documents")
    shelf = F.when(F.col("doc_id") % 10 == 0, F.lit("")).otherwise(F.concat(F.lit("/shelf"), F.floor(F.col("doc_id") / 100).cast("string")))
    path = F.concat(F.coalesce("source", F.lit("unknown")), F.coalesce(shelf, F.lit("")), F.lit("/doc"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    return scan(docs.withColumn("path", path))
