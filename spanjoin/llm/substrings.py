"""Removal of long repeated passages, over a compacted de Bruijn graph of sampled token k-mers.

A window is ``window`` (35) consecutive words; it is repeated if its words also start anywhere else. Every window names
one of its k-mers (the least in hash order), so equal windows name equal k-mers at equal places. The named k-mers are
the graph's nodes, about two in thirty words; the words before and behind a node that its windows can reach are its
edges, known together by one hash. By Spark joins:

1. nodes met once are dropped: no window that names them can repeat;
2. a node with one way in and one way out, or an occurrence that shares both with another, is a nonbranching path: all
   windows that name it repeat, without a look at them;
3. at branching nodes, the windows of each distinct path are hashed from the source, the ones of shared paths once, and
   counted: a window met twice repeats;
4. windows found that follow on each other compact to long paths, spans of source coordinates, whose words are removed.

Nodes and edges are known by 64-bit hashes, counted windows by 128 bits. Nothing grows with a group's square, and what a
task holds of a document is in proportion to that document.

Rows: a null text has no words. Rows that agree in id and text are judged like any two rows with equal text, so both lose
what they share. Documents shorter than a window lose nothing.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

WINDOW = 35
K = 8
REMEMBERED = 300_000
#: Numbers of eight bytes that are broadcast at most: places to look at, or spans' ends and keys.
ASKED = 4_000_000
BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
INVERSES = tuple(pow(b, -1, 1 << 64) for b in BASES)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        found = self[word] = xxhash.xxh64_intdigest(word)
        return found


class Words:
    """Hashes of a text's words, and of any run of them in constant time."""

    def __init__(self) -> None:
        self.known = _Hashes()

    def read(self, words: list[bytes]) -> np.ndarray:
        if len(self.known) > REMEMBERED:
            self.known.clear()
        return np.fromiter(map(self.known.__getitem__, words), np.uint64, len(words))


class Runs:
    def __init__(self, h: np.ndarray, which: int) -> None:
        up, down = np.full(len(h) + 1, BASES[which], np.uint64), np.full(len(h) + 1, INVERSES[which], np.uint64)
        up[0] = down[0] = 1
        self.down = np.cumprod(down)
        self.sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h * np.cumprod(up)[:-1])])

    def of(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return _mix((self.sums[stop] - self.sums[start]) * self.down[start])


def _sliding(x: np.ndarray, width: int, pick) -> np.ndarray:
    """``pick`` (minimum or maximum) over each run of ``width`` values."""
    have = 1
    while have * 2 <= width:
        x = pick(x[:-have], x[have:])
        have *= 2
    return pick(x[: len(x) - (width - have)], x[width - have :]) if have < width else x


def nodes(h: np.ndarray, window: int = WINDOW, k: int = K) -> tuple[np.ndarray, ...] | None:
    """For each place that windows name: node, the ways in and out of it, place, and the first and last window that name it."""
    n, reach = len(h), window - k
    if n < window:
        return None
    runs = Runs(h, 0)
    at = np.arange(n - k + 1)
    kmers = runs.of(at, at + k)
    least = _sliding(kmers, reach + 1, np.minimum)
    # a place is named if its k-mer is the least of some window that holds it
    padded = np.concatenate([np.zeros(reach, np.uint64), least, np.zeros(reach, np.uint64)])
    place = np.flatnonzero(_sliding(padded, reach + 1, np.maximum) == kmers)
    own = kmers[place]
    # the windows that name it lie together: up to the nearest smaller k-mers on both sides
    first, last = _named(least, own, place, reach)
    left, right = np.maximum(place - reach, 0), np.minimum(place + k + reach, n)
    way_in = _mix(runs.of(left, place) + (place - left).astype(np.uint64))
    way_out = _mix(runs.of(place + k, right) + (right - place).astype(np.uint64))
    return own, _mix(way_in * np.uint64(BASES[1]) + way_out), place, first, last


def _named(least: np.ndarray, own: np.ndarray, place: np.ndarray, reach: int) -> tuple[np.ndarray, np.ndarray]:
    lo, hi = np.maximum(place - reach, 0), np.minimum(place, len(least) - 1)
    offsets = np.arange(reach + 1)
    grid = np.minimum(lo[:, None] + offsets, hi[:, None])
    named = least[grid] == own[:, None]
    return grid[np.arange(len(place)), named.argmax(axis=1)], grid[np.arange(len(place)), reach - named[:, ::-1].argmax(axis=1)]


def occurrences(rows: DataFrame, window: int = WINDOW, k: int = K) -> DataFrame:
    """Every place that windows name in ``rows`` (``key``, ``text``); ``at`` packs the place and its windows' ends."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = Words()
        for batch in C.slices(batches):
            keys = batch.column("key").to_pylist()
            parts = []
            for key, text in zip(keys, C.raw_texts(batch), strict=True):
                split = text.split()
                if len(split) >= window and (found := nodes(words.read(split), window, k)) is not None:
                    parts.append((key, found))
            if parts:
                cols = [np.concatenate([p[1][j] for p in parts]).astype(np.uint64).view(np.int64) for j in range(5)]
                owner = np.repeat(np.arange(len(parts)), [len(p[1][0]) for p in parts])
                packed = (cols[2] << 16) | ((cols[2] - cols[3]) << 8) | (cols[2] - cols[4])
                keyed = pa.array([p[0] for p in parts], pa.binary()).take(pa.array(owner))
                yield pa.RecordBatch.from_arrays([keyed, *map(pa.array, cols[:2]), pa.array(packed)], ["key", "node", "ways", "at"])

    return C.map_arrow(rows, run, "key binary, node long, ways long, at long")


def _windows(rows: DataFrame, window: int) -> DataFrame:
    """Hashes of the windows that ``open`` asks for; ``key`` and ``at`` only where the answer must come back."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = Words()
        for batch in C.slices(batches, most_bytes=2 << 20):
            parts: list[tuple] = []
            for key, text, asked in zip(batch.column("key").to_pylist(), C.raw_texts(batch), batch.column("open").to_pylist(), strict=True):
                h = words.read(text.split())
                start, back = [], []
                for x in sorted(asked):
                    place = x >> 17
                    own = np.arange(place - (x >> 9 & 255), place - (x >> 1 & 255) + 1)
                    start.append(own)
                    back.append(np.full(len(own), bool(x & 1)))
                start, back = np.concatenate(start), np.concatenate(back)
                start, pick = np.unique(start, return_index=True)
                parts.append((key, start, back[pick], Runs(h, 0).of(start, start + window), Runs(h, 1).of(start, start + window)))
            if parts:
                back = np.concatenate([p[2] for p in parts])
                owner = np.repeat(np.arange(len(parts)), [len(p[1]) for p in parts])
                keyed = pa.array([p[0] for p in parts], pa.binary()).take(pa.array(np.where(back, owner, 0), mask=~back))
                at = pa.array(np.concatenate([p[1] for p in parts]).astype(np.int32), mask=~back)
                yield pa.RecordBatch.from_arrays([*[pa.array(np.concatenate([p[j] for p in parts]).view(np.int64)) for j in (3, 4)], keyed, at], ["h1", "h2", "key", "at"])

    return C.map_arrow(rows, run, "h1 long, h2 long, key binary, at int")


def repeated(rows: DataFrame, window: int = WINDOW, k: int = K) -> tuple[DataFrame, list[str]]:
    """``key`` and ``spans``: first and last start (inclusive) of repeated windows in each row of ``rows`` (``key``, ``text``) that has any."""
    spark = rows.sparkSession
    if not k < window <= k + 128:
        raise ValueError("a window must be longer than a k-mer, by 128 words at most")
    seen, seen_path = C.written(occurrences(rows, window, k), "nodes")
    # written first, so that the join's sides are plain exchanges, whose hot nodes Spark can split
    again, again_path = C.materialise(seen.groupBy("node").agg(F.count("*").alias("n")).where("n > 1").select("node"), "met-again")
    kept, kept_path = C.written(seen.join(again, "node", "left_semi"), "repeated-nodes")
    C.discard(spark, seen_path, again_path)
    C.release_shuffles(spark)

    paths, paths_path = C.materialise(kept.groupBy("node", "ways").agg(F.count("*").alias("n"), F.min(F.struct("key", "at")).alias("first")), "paths")
    forks, forks_path = C.materialise(paths.groupBy("node").agg(F.count("*").alias("m")).where("m > 1").select("node", F.lit(True).alias("branching")), "branching")
    told = paths.join(forks, "node", "left").select("node", "ways", "n", "first", F.col("branching").isNotNull().alias("branches"))
    told, told_path = C.materialise(told, "paths-told")
    marked = kept.join(told, ["node", "ways"])
    marked = marked.select("key", "at", (F.col("branches") & (F.col("n") == 1)).alias("alone"), (F.col("branches") & ((F.col("n") == 1) | (F.col("first") == F.struct("key", "at")))).alias("ask"))
    marked, marked_path = C.compact(marked, "marks")
    C.discard(spark, kept_path, paths_path, forks_path, told_path)
    C.release_shuffles(spark)

    asks = marked.where("ask").select("key", F.shiftleft("at", 1).bitwiseOR(F.col("alone").cast("long")).alias("ask"))
    asked = C.sized(asks.groupBy("key").agg(F.collect_list("ask").alias("open")), asks.limit(ASKED + 1).count() <= ASKED)
    hashed, hashed_path = C.materialise(_windows(rows.join(asked, "key").select("key", "text", "open"), window), "windows")
    # a shared path's windows are hashed from one row but stand for two at least
    met, met_path = C.materialise(hashed.groupBy("h1", "h2").agg(F.sum(F.when(F.col("key").isNull(), 2).otherwise(1)).alias("n"), F.count("key").alias("asking")).where("n > 1 and asking > 0").select("h1", "h2"), "met-windows")
    found = hashed.where("key is not null").join(met, ["h1", "h2"], "left_semi").select("key", F.col("at").alias("first"), F.col("at").alias("last"))
    sure = marked.where("not alone").select("key", (F.shiftright("at", 16) - F.shiftright("at", 8).bitwiseAND(255)).cast("int").alias("first"), (F.shiftright("at", 16) - F.col("at").bitwiseAND(255)).cast("int").alias("last"))
    # starts that follow on each other in a document are one path: compacted to its two ends
    every, order = sure.unionByName(found), Window.partitionBy("key").orderBy("first")
    reach = F.max("last").over(order.rowsBetween(Window.unboundedPreceding, -1))
    parted = every.withColumn("cut", F.when(reach.isNull() | (F.col("first") > reach + 1), 1).otherwise(0)).withColumn("path", F.sum("cut").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    spans = parted.groupBy("key", "path").agg(F.min("first").alias("first"), F.max("last").alias("last")).groupBy("key").agg(F.collect_list(F.struct("first", "last")).alias("spans"))
    spans, spans_path = C.compact(spans, "spans")
    C.discard(spark, hashed_path, met_path, marked_path)
    C.release_shuffles(spark)
    size = spans.agg(F.count("*").alias("docs"), F.sum(F.size("spans")).alias("spans")).first()
    return C.sized(spans, 4 * size.docs + (size.spans or 0) <= ASKED // 2), [spans_path]


OUTPUTS = {"n_words": T.LongType(), "n_removed": T.LongType(), "kept": T.StringType(), "kept_sha256": T.StringType(), "removed": T.ArrayType(T.StructType([T.StructField("first", T.IntegerType()), T.StructField("stop", T.IntegerType())]))}


def remove_repeated(docs: DataFrame, keep: list[str], outputs: list[str], id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, k: int = K) -> DataFrame:
    """The columns ``keep`` and those of ``OUTPUTS`` that ``outputs`` names, which replace columns of their names; ``removed`` are spans of word places."""
    keep = [c for c in keep if c not in outputs]
    rows = docs.select(C.row_key(id_col, text_col).alias("key"), C.col(text_col).alias("text"))
    spans, _ = repeated(rows, window, k)
    full = docs.select(C.row_key(id_col, text_col).alias("key"), C.col(text_col).alias("text"), *[C.col(c).alias(f"k{i}") for i, c in enumerate(keep)])
    full = full.join(spans, "key", "left").select("text", "spans", *[f"k{i}" for i in range(len(keep))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            out: dict[str, list] = {c: [] for c in outputs}
            for text, spans in zip(C.raw_texts(batch), batch.column("spans"), strict=True):
                words = text.split()
                n, gone, left = len(words), [], words
                if spans.is_valid:
                    flat = spans.values
                    change = np.zeros(n + 1, np.int64)
                    np.add.at(change, flat.field("first").to_numpy(), 1)
                    np.add.at(change, flat.field("last").to_numpy() + window, -1)
                    covered = np.cumsum(change)[:n] > 0
                    edges = np.flatnonzero(np.diff(np.concatenate([[0], covered.view(np.int8), [0]])))
                    gone = list(zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True))
                    left = [words[i] for i in np.flatnonzero(~covered)]
                for c in outputs:
                    if c == "removed":
                        out[c].append([{"first": a, "stop": b} for a, b in gone])
                    else:
                        out[c].append(n if c == "n_words" else n - len(left) if c == "n_removed" else b" ".join(left).decode() if c == "kept" else hashlib.sha256(b" ".join(left)).hexdigest())
            kinds = {"n_words": pa.int64(), "n_removed": pa.int64(), "removed": pa.list_(pa.struct([("first", pa.int32()), ("stop", pa.int32())]))}
            yield pa.RecordBatch.from_arrays([*batch.columns[2:], *[pa.array(out[c], kinds.get(c, pa.string())) for c in outputs]], [*keep, *outputs])

    return C.map_arrow(full, run, T.StructType([*[T.StructField(c, docs.schema[c].dataType) for c in keep], *[T.StructField(c, OUTPUTS[c]) for c in outputs]]))


def op9_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return remove_repeated(C.table(spark, sf_dir, "documents"), ["doc_id"], ["n_words", "n_removed", "kept_sha256"])
