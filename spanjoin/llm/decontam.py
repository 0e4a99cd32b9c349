"""Benchmark decontamination: item-sized windows against the items that share enough of their shingles.

Words are runs of letters and digits, lower-cased. Every window of an item's length in words is a multiset of 5-word
shingles (of all its words, if fewer); a text shorter than the item is one window, if it is long enough to be similar.
A window passes if the weighted Jaccard similarity of the shingles is ``similar`` or more.

That takes a fixed share of shingles in common, so windows with fewer of the benchmark's are not looked at; and of an item
only its rarest shingles are indexed, as many as leave too few for the share if all of them are missing. Neither loses a match. Items
are taken in blocks of bounded number and bytes, and each block is broadcast; the documents are read once for each block
and never shuffled. Long texts are gone through in pieces that overlap by the longest item.

Rows: null texts and items have no words; items without words match nothing. Repeated rows are each reported. One row for
each document and item: the most similar window, the first among equals. An item beyond ``ITEM_BYTES`` characters is
looked for in parts of that length, each of which counts as the item.
"""

from __future__ import annotations

import math
import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

WORD, BETWEEN = re.compile(r"[^\W_]+"), re.compile(r"[\W_]")
SHINGLE = 5
SIMILAR = 0.8
#: Items of a block and its bytes on average, and so about the most that is broadcast at a time.
BLOCK, BLOCK_BYTES = 20_000, 16 << 20
ITEM_BYTES = 1 << 20
#: Characters of a text that are looked at in one go, at least.
PIECE = 1 << 20
MULTIPLIER = 0x9E3779B97F4A7C15


def words_of(text: str | None) -> list[str]:
    return WORD.findall(text.lower()) if text else []


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingles(numbers: np.ndarray, size: int) -> np.ndarray:
    """Hashes of the runs of ``size`` word numbers."""
    out = np.zeros(max(0, len(numbers) - size + 1), np.uint64)
    for i in range(size):
        out = _mix(out * np.uint64(MULTIPLIER) + numbers[i : len(numbers) - size + 1 + i])
    return out


def bits_of(hashes: np.ndarray) -> np.ndarray:
    """A row of +1 and -1 for each hash."""
    flat = np.unpackbits(hashes.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
    return flat.astype(np.int32) * 2 - 1


def simhash(sums: np.ndarray) -> np.ndarray:
    return np.packbits(sums > 0, axis=-1).view(">u8").astype(np.uint64).reshape(-1)


class Item:
    def __init__(self, item_id: int, found: np.ndarray) -> None:
        self.id = item_id
        self.shingles = Counter(found.tolist())
        self.distinct = np.unique(found)
        self.size = len(found)


class Benchmark:
    """One block of items, by shingle size and number of shingles."""

    def __init__(self, items: list[tuple[int, str | None]], shingle: int = SHINGLE, similar: float = SIMILAR) -> None:
        self.similar = similar
        self.number: dict[str, int] = {}
        self.groups: dict[int, dict[int, list[Item]]] = defaultdict(lambda: defaultdict(list))
        known: dict[int, set[int]] = defaultdict(set)
        self.piece, self.longest = PIECE, 1
        for item_id, text in items:
            words = words_of(text)
            if not words:
                continue
            self.piece, self.longest = max(self.piece, 4 * len(text)), max(self.longest, len(words))
            numbers = np.array([self.number.setdefault(w, xxhash.xxh64_intdigest(w) | 1) for w in words], np.uint64)
            size = min(shingle, len(words))
            item = Item(item_id, shingles(numbers, size))
            self.groups[size][item.size].append(item)
            known[size] |= set(item.shingles)
        self.groups = {s: dict(x) for s, x in self.groups.items()}
        self.known = {s: np.array(sorted(x), np.uint64) for s, x in known.items()}
        self.index: dict[tuple[int, int], dict[int, list[Item]]] = {}
        for s, by in self.groups.items():
            held = Counter(x for own in by.values() for item in own for x in item.shingles)
            for n, own in by.items():
                table: dict[int, list[Item]] = defaultdict(list)
                for item in own:
                    left = n - math.ceil(n * similar - 1e-9) + 1
                    for x in sorted(item.shingles, key=lambda x: (held[x], x)):
                        if left <= 0:
                            break
                        table[x].append(item)
                        left -= item.shingles[x]
                self.index[s, n] = dict(table)

    def scan(self, text: str | None) -> list[tuple[int, int, int, float]]:
        """Item, first word, number of words and similarity of the best window for each item that the text holds."""
        if not text or len(text) <= self.piece:
            return self._scan(words_of(text))
        best: dict[int, tuple[int, int, int, float]] = {}
        words, at, first = [], 0, 0
        while at < len(text):
            end = min(len(text), at + self.piece)
            if end < len(text):
                found = BETWEEN.search(text, end)
                end = found.start() if found else len(text)
            words += words_of(text[at:end])
            for item, start, n, alike in self._scan(words):
                if item not in best or alike > best[item][3]:
                    best[item] = (item, first + start, n, alike)
            # the next piece starts with as many words as the longest item has
            first, words, at = first + max(0, len(words) - self.longest), words[-self.longest :], end
        return [best[k] for k in sorted(best)]

    def _scan(self, words: list[str]) -> list[tuple[int, int, int, float]]:
        numbers = np.fromiter((self.number.get(w, 0) for w in words), np.uint64, len(words))
        in_any = numbers != 0
        best: dict[int, tuple[int, int, int, float]] = {}
        for size, by in self.groups.items():
            if len(words) < size:
                continue
            here = np.flatnonzero(np.convolve(in_any, np.ones(size, int), "valid") == size) if size > 1 else np.flatnonzero(in_any)
            if not len(here):
                continue
            hashes = np.zeros(len(words) - size + 1, np.uint64)
            own = np.zeros(len(here), np.uint64)
            for i in range(size):
                own = _mix(own * np.uint64(MULTIPLIER) + numbers[here + i])
            known = self.known[size]
            hit = known[np.minimum(np.searchsorted(known, own), len(known) - 1)] == own
            if not hit.any():
                continue
            hits = np.zeros(len(hashes) + 1, np.int64)
            hits[here[hit] + 1] = 1
            hits = np.cumsum(hits)
            # shingles outside the benchmark take part in a window's fingerprint too
            spelled = np.fromiter((self.number.get(w) or xxhash.xxh64_intdigest(w) | 1 for w in words), np.uint64, len(words))
            hashes = shingles(spelled, size)
            for n in by:
                width = min(n, len(hashes))
                if width < n * self.similar - 1e-9:
                    continue
                least = int(np.ceil((n + width) * self.similar / (1 + self.similar) - 1e-9))
                starts = np.flatnonzero(hits[width:] - hits[:-width] >= least)
                if not len(starts):
                    continue
                lo, hi = int(starts[0]), int(starts[-1]) + width
                part, table = hashes[lo:hi], self.index[size, n]
                near = {id(item): item for x in set(part[np.diff(hits[lo : hi + 1]) > 0].tolist()) for item in table.get(x, ())}
                for item in near.values():
                    inside = np.concatenate([[0], np.cumsum(np.isin(part, item.distinct))])
                    for start in starts[inside[starts - lo + width] - inside[starts - lo] >= least].tolist():
                        window = Counter(hashes[start : start + width].tolist())
                        common = sum((window & item.shingles).values())
                        alike = common / (n + width - common)
                        if alike >= self.similar and (item.id not in best or alike > best[item.id][3] or alike == best[item.id][3] and start < best[item.id][1]):
                            best[item.id] = (item.id, start, width + size - 1, alike)
        return [best[k] for k in sorted(best)]


def _blocks(benchmark: DataFrame, item_col: str, item_text: str, block: int) -> Iterator:
    """Broadcasts of the items, ``block`` of them and ``BLOCK_BYTES`` at a time on average."""
    spark = benchmark.sparkSession
    parts = F.transform(F.sequence(F.lit(0), F.greatest(F.lit(0), F.floor((F.char_length("text") - 1) / ITEM_BYTES).cast("int"))), lambda i: F.substring("text", i * ITEM_BYTES + 1, F.lit(ITEM_BYTES)))
    items = benchmark.select(C.col(item_col).cast("long").alias("item"), C.col(item_text).alias("text")).where("text is not null").select("item", F.explode(parts).alias("text"))
    sizes = items.agg(F.count("*").alias("n"), F.sum(F.octet_length("text")).alias("bytes")).first()
    blocks = max(1, -(-sizes.n // block), -(-(sizes.bytes or 0) // BLOCK_BYTES))
    for b in range(blocks):
        own = items.where(F.pmod(F.xxhash64("item", "text"), F.lit(blocks)) == b).orderBy("item", "text").collect()
        yield spark.sparkContext.broadcast([(x.item, x.text) for x in own])


def matches(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", block: int = BLOCK, **how) -> DataFrame:
    """``id_col``, ``item_id``, ``start``, ``n_words``, ``similarity``."""
    rows = docs.select(C.col(id_col).alias("id"), C.col(text_col).alias("text"))
    schema = T.StructType([rows.schema["id"], *(T.StructField(*x) for x in (("item_id", T.LongType()), ("start", T.IntegerType()), ("n_words", T.IntegerType()), ("similarity", T.DoubleType())))])
    out = None
    for shared in _blocks(benchmark, item_col, item_text, block):

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            held = Benchmark(shared.value, **how)
            for batch in C.slices(batches):
                found = [held.scan(x) for x in batch.column("text").to_pylist()]
                take = pa.array(np.repeat(np.arange(len(found)), [len(x) for x in found]))
                flat = [x for own in found for x in own]
                cols = list(zip(*flat, strict=True)) if flat else [[]] * 4
                kinds = (pa.int64(), pa.int32(), pa.int32(), pa.float64())
                yield pa.RecordBatch.from_arrays([batch.column("id").take(take), *[pa.array(list(x), k) for x, k in zip(cols, kinds, strict=True)]], schema.names)

        part = C.map_arrow(rows, run, schema)
        out = part if out is None else out.unionByName(part)
    return out.withColumnRenamed("id", id_col)


def clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", block: int = BLOCK, **how) -> DataFrame:
    """The rows of ``docs`` that hold no item, whatever their other columns; nothing is shuffled."""
    for shared in _blocks(benchmark, item_col, item_text, block):

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            held = Benchmark(shared.value, **how)
            for batch in C.slices(batches, text_col):
                yield batch.filter(pa.array([not held.scan(x) for x in batch.column(text_col).to_pylist()], pa.bool_()))

        docs = C.map_arrow(docs, run, docs.schema)
    return docs


def op8_decontaminate(spark, sf_dir: str) -> DataFrame:
    return matches(C.table(spark, sf_dir, "documents"), C.table(spark, sf_dir, "benchmark")).withColumn("similarity", F.round("similarity", 9))
