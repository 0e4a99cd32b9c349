"""Near copies by exact similarity of five-word shingles: the SimHash operator at the pipeline's similarity.

Two texts are near copies if the Jaccard similarity of their sets of shingles is ``similar`` (0.8) or more; a group is a
connected component of such pairs. At that similarity two SimHash fingerprints differ in about ten of 64 bits, and in up
to 24; blocks that guarantee an equal one are then two or three bits wide and part nothing. So the shards are named by
bands of min-hashes instead: ``BANDS`` bands of ``ROWS``, and a pair at 0.8 shares none with probability
(1 - 0.8^4)^28 = 4e-7. Members of a shard are linked in a star, and the stars' components are candidate groups.

A candidate group is dealt to blocks of about ``BLOCK`` members and ``BLOCK_BYTES`` of text. In each block a BK-tree over the
fingerprints names the pairs within ``RADIUS`` bits, and, nearest first, they are verified by their shingle sets until the
block has all its links. A group of several blocks has ``PIVOTS`` members in every block, so that one dense group comes
out linked. What is still apart then meets once more, block against block, but for the largest part, which is whole
already: exact, and no task holds more than two blocks. Nothing counts as a copy that isn't verified.

Rows: words are parted by ASCII blanks, A-Z lower-cased. Texts of fewer words than a shingle are one shingle, and texts
without words are equal. Rows without an id can't be told apart: they stay, and take no part.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common as C
from .decontam import _mix, bits_of, shingles, simhash
from .simhash import BKTree, components

SHINGLE = 5
SIMILAR = 0.8
BANDS, ROWS = 28, 4
RADIUS = 24
BLOCK, BLOCK_BYTES, PIVOTS = 512, 4 << 20, 32
AT_ONCE = 1024
#: Members (about 150 bytes each) that are broadcast at most.
SENT = 200_000
_SEEDS = _mix(np.arange(1, BANDS * ROWS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def shingle_set(words: list[bytes], shingle: int = SHINGLE) -> np.ndarray:
    """The sorted hashes of the distinct shingles."""
    numbers = np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))
    return np.unique(shingles(numbers, min(shingle, len(words)))) if words else np.zeros(1, np.uint64)


def bands(found: np.ndarray) -> np.ndarray:
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(found), AT_ONCE):
        np.minimum(least, _mix(found[i : i + AT_ONCE, None] ^ _SEEDS).min(axis=0), out=least)
    out = np.arange(BANDS, dtype=np.uint64)
    for row in least.reshape(BANDS, ROWS).T:
        out = _mix(out * np.uint64(0x9E3779B97F4A7C15) + row)
    return out.view(np.int64)


def fingerprint(found: np.ndarray) -> int:
    """SimHash of a set of shingles."""
    sums = np.zeros(64, np.int64)
    for i in range(0, len(found), 4 * AT_ONCE):
        sums += bits_of(found[i : i + 4 * AT_ONCE]).sum(axis=0)
    return int(simhash(sums[None, :])[0])


def _words(text: bytes) -> tuple[list[bytes], bytes]:
    words = text.lower().split()
    return words, xxhash.xxh3_128_digest(b" ".join(words))


def sketches(rows: DataFrame) -> DataFrame:
    """``id``, ``key``, the digest of the words, ``bands`` and ``n_bytes``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            texts = C.raw_texts(batch)
            made = [_words(x) for x in texts]
            flat = np.concatenate([bands(shingle_set(w)) for w, _ in made])
            held = pa.ListArray.from_arrays(pa.array(np.arange(0, len(flat) + 1, BANDS, dtype=np.int32)), pa.array(flat))
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([k for _, k in made], pa.binary()), held, pa.array([len(x) for x in texts], pa.int64())], ["id", "key", "bands", "n_bytes"])

    return C.map_arrow(rows, run, f"id {rows.schema['id'].dataType.simpleString()}, key binary, bands array<long>, n_bytes long")


def stars(dealt: DataFrame) -> DataFrame:
    """``a``, ``b``: each member of a ``shard`` with its smallest ``key``."""
    dealt = dealt.repartition(C.partitions(dealt.sparkSession), "shard").sortWithinPartitions("shard", "key")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, hub = None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            shard, key = batch.column("shard").to_numpy(), batch.column("key")
            starts = np.r_[True, shard[1:] != shard[:-1]]
            goes_on = shard[0] == last
            first = np.maximum.accumulate(np.where(starts, np.arange(len(shard)), 0))
            linked = first != np.arange(len(shard))
            if goes_on:
                own = int(np.argmax(first > 0)) if first[-1] > 0 else len(shard)
                yield pa.RecordBatch.from_arrays([pa.array([hub] * own, pa.binary()), key.slice(0, own)], ["a", "b"])
                linked[:own] = False
            if linked.any():
                yield pa.RecordBatch.from_arrays([key.take(pa.array(first[linked])), key.filter(pa.array(linked))], ["a", "b"])
            if not goes_on or first[-1] > 0:
                last, hub = shard[-1], key[int(first[-1])].as_py()

    return C.map_arrow(dealt, run, "a binary, b binary")


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


def forest(sets: list[np.ndarray], known: list | None = None, similar: float = SIMILAR, radius: int = RADIUS) -> list[tuple[int, int]]:
    """Verified links that connect each group of ``sets``; those that share a ``known`` part count as connected."""
    prints, sizes = [fingerprint(x) for x in sets], [len(x) for x in sets]
    tree, found = BKTree(), []
    first: dict = {}
    root = list(range(len(sets))) if known is None else [first.setdefault(x, i) for i, x in enumerate(known)]

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = i = root[root[i]]
        return i

    for i, value in enumerate(prints):
        for j in sorted(tree.within(value, radius), key=lambda j: (prints[j] ^ value).bit_count()):
            a, b = find(i), find(j)
            if a != b and min(sizes[i], sizes[j]) >= similar * max(sizes[i], sizes[j]) - 1e-9 and similarity(sets[i], sets[j]) >= similar:
                root[max(a, b)] = min(a, b)
                found.append((j, i))
        tree.add(value)
    return found


def verified(members: DataFrame, similar: float = SIMILAR) -> DataFrame:
    """``a``, ``b`` from ``block``, ``key``, ``part`` and ``text``: links that hold between members of a block in different parts."""
    members = members.repartition(C.partitions(members.sparkSession), "block").sortWithinPartitions("block", "key")

    def links(held: list[tuple[bytes, bytes, np.ndarray]]) -> pa.RecordBatch:
        made = forest([x for _, _, x in held], [p for _, p, _ in held], similar)
        return pa.RecordBatch.from_arrays([pa.array([held[p[s]][0] for p in made], pa.binary()) for s in (0, 1)], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, []
        for batch in C.slices(batches):
            for block, key, part, text in zip(*(batch.column(c).to_pylist() for c in ("block", "key", "part")), C.raw_texts(batch), strict=True):
                if block != last:
                    if len(held) > 1:
                        yield links(held)
                    last, held = block, []
                words, own = _words(text)
                if own == key and (not held or held[-1][0] != key):  # an id may stand for two texts
                    held.append((key, part, shingle_set(words)))
        if len(held) > 1:
            yield links(held)

    return C.map_arrow(members, run, "a binary, b binary")


def _named(*parts) -> Column:
    return F.concat_ws("-", *[x.cast("string") for x in parts])


def _texts(members: DataFrame, rows: DataFrame) -> DataFrame:
    """``members`` with their texts. Few members go to the texts, so that the others' texts aren't shuffled."""
    return C.sized(members, members.limit(SENT + 1).count() <= SENT).join(rows, "id")


def links_within(members: DataFrame, rows: DataFrame, similar: float = SIMILAR, block: int = BLOCK) -> DataFrame:
    """``a``, ``b``: all links that hold within candidate groups. ``members``: ``root``, ``key``, ``id`` and ``n_bytes``; ``rows``: ``id``, ``text``."""
    spark = members.sparkSession
    whole = F.hex("root")
    of = lambda c, n: F.pmod(F.xxhash64("key", F.lit(c)), n)
    blocks = lambda n, size: F.greatest(F.ceil(n / block), F.ceil(size / BLOCK_BYTES), F.lit(1))
    sizes = members.groupBy("root").agg(F.count("*").alias("n"), F.sum("n_bytes").alias("size"))
    sizes = sizes.where("n > 1").select("root", "n", blocks(F.col("n"), F.col("size")).alias("blocks"))
    dealt, dealt_used = C.materialise(members.join(sizes, "root"), "members")
    pivot = (F.col("blocks") > 1) & (of(1, F.col("n")) < PIVOTS)
    at = F.when(pivot, F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)).otherwise(F.array(of(0, F.col("blocks"))))
    inside = dealt.select("root", "id", "key", F.explode(at).alias("at")).select("id", _named(whole, F.col("at")).alias("block"), "key", F.col("key").alias("part"))
    found, _ = C.compact(verified(_texts(inside, rows), similar), "links-within")
    large = dealt.where("blocks > 1")
    if large.isEmpty():
        C.discard(spark, dealt_used)
        return found
    part = components(found).withColumnRenamed("node", "key").withColumnRenamed("root", "part")
    large = large.join(part, "key", "left").withColumn("part", F.coalesce("part", "key"))
    parts = large.groupBy("root", "part").agg(F.count("*").alias("n"), F.sum("n_bytes").alias("size"))
    most = parts.groupBy("root").agg(F.max(F.struct("n", "part")).alias("most"), F.count("*").alias("parts")).where("parts > 1").select("root", F.col("most.part").alias("main"))
    apart = parts.join(most, "root").groupBy("root").agg(*[blocks(F.sum(F.when(x, F.col("n")).otherwise(0)), F.sum(F.when(x, F.col("size")).otherwise(0))).alias(y) for x, y in ((F.col("part") == F.col("main"), "m"), (F.col("part") != F.col("main"), "r"))])
    large = large.select("root", "key", "id", "part").join(most, "root").join(apart, "root")
    # blocks 0..m-1 hold the main part, the others the rest; the main part's blocks don't meet each other
    ours = F.when(F.col("part") == F.col("main"), of(2, F.col("m"))).otherwise(F.col("m") + of(2, F.col("r")))
    others = F.when(F.col("part") == F.col("main"), F.sequence(F.col("m"), F.col("m") + F.col("r") - 1)).otherwise(F.sequence(F.lit(0).cast("bigint"), F.col("m") + F.col("r") - 1))
    met = large.select("root", "key", "id", "part", ours.alias("own"), F.explode(others).alias("other"))
    across = met.select("id", _named(whole, F.least("own", "other"), F.greatest("own", "other")).alias("block"), "key", "part")
    second, _ = C.compact(verified(_texts(across, rows), similar), "links-across")
    C.discard(spark, dealt_used)
    return found.unionByName(second)


def dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similar: float = SIMILAR, block: int = BLOCK) -> DataFrame:
    """The documents less those whose group holds a smaller id."""
    spark = docs.sparkSession
    rows = docs.select(C.col(id_col).alias("id"), C.col(text_col).alias("text")).where("id is not null")
    drawn, drawn_used = C.materialise(sketches(rows), "sketches")
    distinct, distinct_used = C.materialise(drawn.groupBy("key").agg(F.min("id").alias("first"), F.count("*").alias("copies"), F.first("bands").alias("bands"), F.max("n_bytes").alias("n_bytes")), "sketches-distinct")
    roots = components(stars(distinct.select(F.explode("bands").alias("shard"), "key"))).withColumnRenamed("node", "key")
    members = distinct.select("key", F.col("first").alias("id"), "n_bytes").join(roots, "key")
    roots = components(links_within(members, rows, similar, block)).withColumnRenamed("node", "key")
    linked = distinct.select("key", "first", "copies").join(roots, "key", "left").withColumn("root", F.coalesce("root", "key"))
    smallest = linked.groupBy("root").agg(F.min("first").alias("least"))
    known = linked.join(smallest, "root").where("copies > 1 or least < first").select("key", "least")
    gone, _ = C.compact(drawn.select("id", "key").join(known, "key").where("id > least").select("id").distinct(), "near-copies")
    C.discard(spark, drawn_used, distinct_used)
    C.release_shuffles(spark)
    return docs.join(gone.withColumnRenamed("id", id_col), id_col, "left_anti").select(*[C.col(c) for c in docs.columns])
