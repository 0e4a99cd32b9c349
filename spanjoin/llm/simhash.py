"""SimHash near-duplicate groups, found with BK-trees over multi-index shards.

Two fingerprints that differ in at most ``radius`` (2) of 64 bits agree in at least two of four 16-bit blocks. Each
distinct fingerprint therefore goes to the six shards named by a pair of its blocks, and every link lies whole inside
one shard. A shard's members are held in a BK-tree, whose children are keyed by their Hamming distance to the parent; a
query follows only edges within the radius. A shard emits just the links that join two of its trees' groups, so that
dense groups cost rows in proportion to their members. A shard above ``shard_bound`` members is cut again by the same
argument on its other 32 bits; below that a shard has 48 fixed bits, and so 65,536 distinct members at most.

Groups are then the connected components of the links, by alternating star contractions in Spark joins.

Rows: a null text counts as empty; texts without words have fingerprint zero. Rows with equal text share a fingerprint.
A null id is never the smallest of its group; a group of null ids alone has a null component.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

SEED = 42
SHINGLES_AT_ONCE = 1 << 15


def fingerprint(text: bytes, shingle: int = 3) -> bytes:
    """Eight bytes: each bit is the majority over the shingles' hashes."""
    words = text.lower().split()  # on bytes: A-Z only, and the ASCII blanks only
    n = len(words)
    if not n:
        return bytes(8)
    if n < shingle:
        return xxhash.xxh64_digest(b" ".join(words), SEED)
    flat, digest = b" ".join(words), xxhash.xxh64_digest
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, n) + 1)
    starts = (ends - np.fromiter(map(len, words), np.int64, n) - 1)[: n - shingle + 1].tolist()
    ends = (ends[shingle - 1 :] - 1).tolist()
    total, count = np.zeros(64, np.int64), len(ends)
    for i in range(0, count, SHINGLES_AT_ONCE):
        hashes = b"".join([digest(flat[s:e], SEED) for s, e in zip(starts[i : i + SHINGLES_AT_ONCE], ends[i : i + SHINGLES_AT_ONCE], strict=True)])
        total += np.unpackbits(np.frombuffer(hashes, np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return np.packbits(total * 2 > count).tobytes()


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """``id_col`` and ``fp``, the fingerprint as a signed long."""
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            found = b"".join([fingerprint(x, shingle) for x in C.raw_texts(batch)])
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(np.frombuffer(found, ">i8").astype(np.int64))], ["id", "fp"])

    schema = T.StructType([rows.schema["id"], T.StructField("fp", T.LongType())])
    return C.map_arrow(rows, run, schema)


class BKTree:
    """Children are keyed by their Hamming distance to the parent."""

    def __init__(self) -> None:
        self.values: list[int] = []
        self.children: list[dict[int, int]] = []

    def add(self, value: int) -> None:
        at, new = 0, len(self.values)
        self.values.append(value)
        self.children.append({})
        if not new:
            return
        while True:
            d = (self.values[at] ^ value).bit_count()
            if d not in self.children[at]:
                self.children[at][d] = new
                return
            at = self.children[at][d]

    def within(self, value: int, radius: int) -> list[int]:
        found, open_ = [], [0] if self.values else []
        while open_:
            at = open_.pop()
            d = (self.values[at] ^ value).bit_count()
            if d <= radius:
                found.append(at)
            open_ += [c for k, c in self.children[at].items() if d - radius <= k <= d + radius]
        return found


def forest(values: list[int], radius: int) -> list[tuple[int, int]]:
    """Links that connect every group of ``values`` within ``radius`` of each other, one fewer than its members."""
    tree, root, links = BKTree(), list(range(len(values))), []

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = i = root[root[i]]
        return i

    for i, value in enumerate(values):
        for j in tree.within(value, radius):
            a, b = find(i), find(j)
            if a != b:
                root[max(a, b)] = min(a, b)
                links.append((value, values[min(a, b)]))
        tree.add(value)
    return links


def _blocks(width: int, source, places: list[int]) -> list:
    return [F.shiftrightunsigned(source, p).bitwiseAND(F.lit((1 << width) - 1)) for p in places]


def _pairs(blocks: list, width: int, tag: int):
    out = []
    for i in range(4):
        for j in range(i + 1, 4):
            out.append(F.lit((tag * 6 + len(out)) << 48).bitwiseOR(F.shiftleft(blocks[i], width)).bitwiseOR(blocks[j]))
    return out


def shards(fps: DataFrame) -> DataFrame:
    """``shard`` and ``fp``, six rows for each fingerprint."""
    return fps.select(F.explode(F.array(*_pairs(_blocks(16, F.col("fp"), [48, 32, 16, 0]), 16, 0))).alias("shard"), "fp")


def _finer(rows: DataFrame) -> DataFrame:
    """Rows of large shards, dealt again by pairs of 8-bit blocks of the bits that the shard leaves open."""
    cases, n = None, 0
    for i in range(4):
        for j in range(i + 1, 4):
            rest = [48 - 16 * b + half for b in range(4) if b not in (i, j) for half in (8, 0)]
            keys = F.array(*[F.struct(F.col("shard").alias("a"), x.alias("b")) for x in _pairs(_blocks(8, F.col("fp"), rest), 8, 1)])
            this = F.shiftrightunsigned(F.col("shard"), 48) == n
            cases = F.when(this, keys) if cases is None else cases.when(this, keys)
            n += 1
    return rows.select(F.explode(cases).alias("k"), "fp").select(F.xxhash64("k.a", "k.b").alias("shard"), "fp")


def links(fps: DataFrame, radius: int = 2, shard_bound: int = 4096) -> DataFrame:
    """``a``, ``b``: links that connect the groups of distinct fingerprints ``fp``. ``radius`` is 2 at most."""
    if not 0 <= radius <= 2:
        raise ValueError("four blocks guarantee pairs of equal blocks up to radius 2")
    spark, dealt = fps.sparkSession, shards(fps)
    large = dealt.groupBy("shard").count().where(F.col("count") > shard_bound).select("shard")
    if not large.isEmpty():
        dealt = dealt.join(large, "shard", "left_anti").unionByName(_finer(dealt.join(large, "shard", "left_semi")))
    dealt = dealt.repartition(C.partitions(spark), "shard").sortWithinPartitions("shard", "fp")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, []
        for batch in batches:
            shard, fp = batch.column("shard").to_numpy(), batch.column("fp").to_numpy().view(np.uint64)
            cuts = [0, *(np.flatnonzero(np.diff(shard)) + 1).tolist(), len(shard)]
            found = []
            for s, e in zip(cuts, cuts[1:], strict=False):
                if s == e:
                    continue
                if shard[s] != last:
                    if len(held) > 1:
                        found += forest(held, radius)
                    last, held = shard[s], []
                held += fp[s:e].tolist()
            if found:
                yield _edges(found)
        if len(held) > 1 and (found := forest(held, radius)):
            yield _edges(found)

    return C.map_arrow(dealt, run, "a long, b long")


def _edges(found: list[tuple[int, int]]) -> pa.RecordBatch:
    both = np.array(found, np.uint64).view(np.int64)
    return pa.RecordBatch.from_arrays([pa.array(both[:, 0]), pa.array(both[:, 1])], ["a", "b"])


#: Links that one task can connect, some hundred bytes each.
LINKS_OF_TASK = 1_000_000


def _roots(u: pa.Array, v: pa.Array) -> tuple[pa.Array, pa.Array]:
    """Nodes and the smallest node of each one's component."""
    met = pa.chunked_array([u, v]).dictionary_encode().unify_dictionaries()
    nodes = met.chunk(0).dictionary
    order = pc.sort_indices(nodes).to_numpy()
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    a, b = (rank[x.indices.to_numpy()] for x in met.chunks)
    label = np.arange(len(order))
    while len(a):
        x, y = label[a], label[b]
        apart = x != y
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while (label[label] != label).any():
            label = label[label]
    nodes = nodes.take(pa.array(order))
    return nodes, nodes.take(pa.array(label))


def _finished(links: DataFrame) -> DataFrame:
    """``node`` and ``root`` of no more than ``LINKS_OF_TASK`` links, in one task."""
    kind = links.schema["u"].dataType
    schema = T.StructType([T.StructField("node", kind), T.StructField("root", kind)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [x for x in batches if x.num_rows]
        if held:
            whole = pa.Table.from_batches(held).combine_chunks()
            found = _roots(whole.column(0).chunk(0), whole.column(1).chunk(0))
            yield pa.RecordBatch.from_arrays(list(found), ["node", "root"])

    return C.map_arrow(links.coalesce(1), run, schema)


def components(edges: DataFrame) -> DataFrame:
    """``node``, ``root``: each node of the links and the smallest node of its component. Nodes without links don't show.

    Star contractions in Spark joins, each a written table, until the links fit into one task, which finishes. Duplicates
    and links that a round has made superfluous are gone by then.
    """
    spark = edges.sparkSession

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())

    now, used = C.materialise(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u != v"), "links")
    if now.count() > LINKS_OF_TASK:
        now, used = C.materialise(now.distinct(), "links")
    before = mark(now)
    while before[0] > LINKS_OF_TASK:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        wide = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = wide.groupBy("u").agg(F.min("v").alias("m"))
        near = wide.join(least, "u")
        star = near.select("u", F.col("m").alias("v")).unionByName(near.where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))).distinct()
        new, new_used = C.written(star, "links")
        C.discard(spark, used)
        C.release_shuffles(spark)
        now, used, after = new, new_used, mark(new)
        if after == before:
            return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
        before = after
    return _finished(now)


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, radius: int = 2, shard_bound: int = 4096) -> DataFrame:
    """``id_col``, ``fp``, ``component_id``: the smallest id that links reach, the row's own included."""
    prints, _ = C.materialise(fingerprints(docs, id_col, text_col, shingle), "simhash")
    distinct, _ = C.materialise(prints.groupBy("fp").agg(F.min("id").alias("first"), F.count("*").alias("copies")), "simhash-distinct")
    roots = components(links(distinct.select("fp"), radius, shard_bound)).withColumnRenamed("node", "fp")
    linked = distinct.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    smallest = linked.groupBy("root").agg(F.min("first").alias("component_id"))
    known = linked.join(smallest, "root").where("copies > 1 or not (component_id <=> first)").select("fp", "component_id")
    return prints.join(known.withColumn("grouped", F.lit(True)), "fp", "left").select(F.col("id").alias(id_col), "fp", F.when(F.col("grouped"), F.col("component_id")).otherwise(F.col("id")).alias("component_id"))


def dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """The documents less those whose group holds a smaller id. Rows without an id can't be told apart and stay."""
    gone = groups(docs, id_col, text_col, **how).where(F.col(id_col) > F.col("component_id")).select(id_col).distinct()
    return docs.join(gone, id_col, "left_anti").select(*[C.col(c) for c in docs.columns])


def op10_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    found = groups(C.table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
