"""Candidate pairs of hulls. The tiled way turns an interval join into an equi-join with bounded replication.

A hull's level is the least allowed tile width that is no shorter than the hull, so it touches two tiles at most there and
on all wider levels. It is native at its own level and a visitor on each wider level that the other side uses. Native
meets native or visitor in an equi-join on level, tile and role, so that two visitors, of which there are many in a wide
tile, never meet there; a pair counts only in the tile of the later start, so none is found twice.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .sliced import MET, Index

STEP = 4
#: Cell numbers have 62 bits, so the last level has one tile.
LEVELS = (*range(0, 62, STEP), 62)
#: Heads of a side that are broadcast at most, by count; a head takes about 100 bytes.
BROADCAST_ROWS = 200_000
#: Heads in a block of the nested loop, and in a part of a block, a power of two.
BLOCK, BITS = 4096, 6
PART = 1 << BITS


def level_of(lo: Column, hi: Column) -> Column:
    length = hi - lo + 1
    out = F.lit(LEVELS[-1])
    for level in reversed(LEVELS[:-1]):
        out = F.when(length <= (1 << level), level).otherwise(out)
    return out


def emit(heads: DataFrame, others: list[int]) -> DataFrame:
    """Heads by ``level`` and ``tile``; ``others`` are the levels that the other side uses."""
    heads = heads.withColumn("own_level", level_of(F.col("lo"), F.col("hi")))
    levels = F.array_distinct(F.concat(F.array("own_level"), F.filter(F.array(*[F.lit(x) for x in others]) if others else F.array().cast("array<int>"), lambda x: x > F.col("own_level"))))
    spread = heads.withColumn("level", F.explode(levels))
    first, last = F.expr("shiftright(lo, level)"), F.expr("shiftright(hi, level)")
    return spread.withColumn("tile", F.explode(F.array_distinct(F.array(first, last)))).withColumn("native", F.col("level") == F.col("own_level")).drop("own_level")


def roles(emitted: DataFrame, side: int) -> DataFrame:
    """``role`` in place of ``native``: equal for natives of both sides (0), and for natives of one side and visitors of the other (1, 2), never for two visitors."""
    native = F.array(F.lit(0), F.lit(1 + side))
    return emitted.withColumn("role", F.explode(F.when(F.col("native"), native).otherwise(F.array(F.lit(2 - side))))).drop("native")


def levels_used(heads: DataFrame) -> list[int]:
    """At most seventeen numbers."""
    return sorted(x[0] for x in heads.select(level_of(F.col("lo"), F.col("hi"))).distinct().collect())


def _side(heads: DataFrame, prefix: str) -> DataFrame:
    return heads.select(*[F.col(c).alias(prefix + c) for c in heads.columns])


def overlap() -> Column:
    return (F.col("r_lo") <= F.col("s_hi")) & (F.col("s_lo") <= F.col("r_hi"))


def blocks(heads: DataFrame) -> DataFrame:
    """Rows of up to ``BLOCK`` ``heads`` that are alike in length and place: the hull of all, ``b_lo`` and ``b_hi``, and ``rows``."""
    names, fields = heads.columns, T.ArrayType(T.StructType(heads.schema.fields))
    at = [level_of(F.col("lo"), F.col("hi")), F.col("lo")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            level, lo, hi = (batch.column(c).to_numpy() for c in ("b_level", "lo", "hi"))
            edges = np.union1d(np.flatnonzero(np.diff(level)) + 1, np.arange(0, batch.num_rows + BLOCK, BLOCK).clip(max=batch.num_rows))
            kept = pa.StructArray.from_arrays([batch.column(c) for c in names], names)
            first = edges[:-1]
            yield pa.RecordBatch.from_arrays([
                pa.array(np.minimum.reduceat(lo, first)), pa.array(np.maximum.reduceat(hi, first)),
                pa.ListArray.from_arrays(pa.array(edges.astype(np.int32)), kept),
            ], ["b_lo", "b_hi", "rows"]) if len(first) else pa.RecordBatch.from_pylist([], schema=pa.schema([("b_lo", pa.int64()), ("b_hi", pa.int64()), ("rows", pa.list_(kept.type))]))

    ordered = heads.withColumn("b_level", at[0]).repartitionByRange("b_level", "lo").sortWithinPartitions("b_level", "lo")
    return ordered.mapInArrow(run, T.StructType([T.StructField("b_lo", T.LongType()), T.StructField("b_hi", T.LongType()), T.StructField("rows", fields)]))


def block_pairs(r: DataFrame, s: DataFrame, blocked: bool = False) -> DataFrame:
    """Blocks of both sides whose hulls meet, as ``r_rows`` and ``s_rows``: a nested loop over blocks, by range predicates only.

    ``blocked``: the sides are blocks already.
    """
    left, right = (_side(x if blocked else blocks(x), p) for x, p in ((r, "r_"), (s, "s_")))
    met = left.crossJoin(right).where("r_b_lo <= s_b_hi and s_b_lo <= r_b_hi")
    return met.select("r_rows", "s_rows")


def tested(a: pa.StructArray, b: pa.StructArray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the pairs that overlap among all pairs of two blocks' heads; every pair is tested."""
    lo_a, hi_a, lo_b, hi_b = (x.field(n).to_numpy() for x in (a, b) for n in ("lo", "hi"))
    found = []
    for at in range(0, len(lo_a), 256):
        i, j = np.nonzero((lo_a[at : at + 256, None] <= hi_b) & (lo_b <= hi_a[at : at + 256, None]))
        found.append((i + at, j))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def tested_by_parts(a: pa.StructArray, b: pa.StructArray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """What ``tested`` finds, by a nested loop over ``PART`` neighbouring heads of either block, then over the heads of two such parts whose hulls meet."""
    sides = []
    for x in (a, b):
        lo, hi = (x.field(n).to_numpy() for n in ("lo", "hi"))
        first = np.arange(0, len(lo), PART)
        more = len(first) * PART - len(lo)
        # what fills up the last part overlaps nothing
        filled = [np.concatenate([y, np.full(more, blank)]).reshape(-1, PART) for y, blank in ((lo, np.iinfo(np.int64).max), (hi, np.iinfo(np.int64).min))]
        sides.append((np.minimum.reduceat(lo, first), np.maximum.reduceat(hi, first), *filled))
    (first_a, last_a, lo_a, hi_a), (first_b, last_b, lo_b, hi_b) = sides
    p, q = np.nonzero((first_a[:, None] <= last_b) & (first_b <= last_a[:, None]))
    for at in range(0, len(p), 64):
        m, n = p[at : at + 64], q[at : at + 64]
        met = lo_a[m][:, :, None] <= hi_b[n][:, None, :]
        met &= lo_b[n][:, None, :] <= hi_a[m][:, :, None]
        found = np.flatnonzero(met)
        k = found >> 2 * BITS  # the pair of parts; then a head in either
        yield (m << BITS)[k] + (found >> BITS & PART - 1), (n << BITS)[k] + (found & PART - 1)


def block_loop(r: DataFrame, s: DataFrame, columns: Sequence[str] | None = None) -> DataFrame:
    """Pairs of heads that overlap, with ``columns`` (all by default). Blocks are written, since every block of the other side goes over them."""
    from .store import materialise

    columns = list(columns or r.columns)
    r, s = (x.select(*dict.fromkeys(["lo", "hi", *columns])) for x in (r, s))
    schema = T.StructType([T.StructField(p + f.name, f.dataType) for x, p in ((r, "r_"), (s, "s_")) for f in (x.schema[c] for c in columns)])

    def given(a: pa.StructArray, b: pa.StructArray, found: list) -> pa.RecordBatch:
        i, j = (pa.array(np.concatenate(x)) for x in zip(*found, strict=True))
        return pa.RecordBatch.from_arrays([x.field(c).take(place) for x, place in ((a, i), (b, j)) for c in columns], schema.names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                a, b = (batch.column(c)[k].values for c in ("r_rows", "s_rows"))
                found, n = [], 0
                for pair in tested_by_parts(a, b):
                    found.append(pair)
                    n += len(pair[0])
                    if n >= 1 << 18:
                        yield given(a, b, found)
                        found, n = [], 0
                if n:
                    yield given(a, b, found)

    made = [materialise(blocks(x), "blocks") for x in (r, s)]
    return block_pairs(*made, blocked=True).mapInArrow(run, schema)


def range_join(r: DataFrame, s: DataFrame, edges: list[int], columns: Sequence[str]) -> DataFrame:
    """Heads of both sides go to every range between ``edges`` that they meet; one task finds a range's pairs by an index of R's hulls."""
    bounds = F.array(*[F.lit(x).cast("bigint") for x in edges]) if edges else F.array().cast("array<bigint>")
    names = list(dict.fromkeys(["lo", "hi", *columns]))

    def range_of(z: Column) -> Column:
        return F.size(F.filter(bounds, lambda x: x <= z))

    def placed(heads: DataFrame, side: int) -> DataFrame:
        return heads.select(F.explode(F.sequence(range_of(F.col("lo")), range_of(F.col("hi")))).alias("part"), F.lit(side).alias("side"), *names)

    schema = T.StructType([T.StructField(p + n, x.schema[n].dataType) for p, x in (("r_", r), ("s_", s)) for n in columns])

    def met(ours: pa.Table, index: Index, theirs: pa.RecordBatch, start: int) -> Iterator[pa.RecordBatch]:
        lo, hi = (theirs.column(c).to_numpy() for c in ("lo", "hi"))
        ranges = index.ranges(lo, hi)
        work = np.cumsum(sum((b - a for a, b in ranges), np.zeros(len(lo), np.int64)))
        own, at = ours.column("lo").to_numpy(), 0
        while at < len(lo):
            n = max(1, int(np.searchsorted(work, (work[at - 1] if at else 0) + MET // 4, side="right")) - at)
            j, i = index.met([(a[at : at + n], b[at : at + n]) for a, b in ranges], lo[at : at + n])
            j += at
            # a pair counts in the range of its later start
            here = np.maximum(own[i], lo[j]) >= start
            i, j = pa.array(i[here]), pa.array(j[here])
            yield pa.RecordBatch.from_arrays([*(ours.column(c).chunk(0).take(i) for c in columns), *(theirs.column(c).take(j) for c in columns)], schema.names)
            at += n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, held, ours, index = -1, [], None, None
        for batch in batches:
            key = batch.column("part").to_numpy().astype(np.int64) * 2 + batch.column("side").to_numpy()
            cut = [0, *(np.flatnonzero(np.diff(key)) + 1).tolist(), len(key)]
            for a, b in zip(cut, cut[1:], strict=False):
                if a == b:
                    continue
                if key[a] >> 1 != part:
                    part, held, ours, index = int(key[a] >> 1), [], None, None
                if key[a] & 1 == 0:
                    held.append(batch.slice(a, b - a))
                elif held:
                    if ours is None:
                        ours = pa.Table.from_batches(held).combine_chunks()
                        index = Index(ours.column("lo").to_numpy(), ours.column("hi").to_numpy())
                    yield from met(ours, index, batch.slice(a, b - a), edges[part - 1] if part else 0)

    both = placed(r, 0).unionByName(placed(s, 1))
    return both.repartitionById(len(edges) + 1, "part").sortWithinPartitions("part", "side").mapInArrow(run, schema)


def hull_candidates(r: DataFrame, s: DataFrame, strategy: str = "tiled", q: list[int] | None = None, columns: Sequence[str] | None = None) -> DataFrame:
    """Pairs of heads whose hulls overlap, columns prefixed ``r_`` and ``s_``.

    ``tiled`` (default), ``nested_loop`` (range predicates only: over blocks of
    heads, then over parts and heads of two blocks that meet), ``broadcast`` (S's heads to every task, if few enough;
    else tiled) or ``range_partition`` (ranges between the quantiles ``q``; wide hulls visit every range they meet).
    ``columns``: the heads' columns that are wanted, all by default.
    """
    if columns is not None and strategy not in ("range_partition", "nested_loop"):
        return hull_candidates(r, s, strategy, q).select(*[p + c for p in ("r_", "s_") for c in columns])
    if strategy == "broadcast":
        if s.limit(BROADCAST_ROWS + 1).count() > BROADCAST_ROWS:
            strategy = "tiled"
        else:
            return _side(r, "r_").join(F.broadcast(_side(s, "s_")), overlap())
    if strategy == "nested_loop":
        return block_loop(r, s, columns)
    if strategy == "range_partition":
        return range_join(r, s, sorted(set(q or [])), columns or r.columns)
    if strategy != "tiled":
        raise ValueError(f"strategy {strategy!r}")
    # a tile has many more pairs than heads, so small tiles mustn't be put into one task for their heads' few bytes
    parts, keys = int(r.sparkSession.conf.get("spark.sql.shuffle.partitions")), ["level", "tile", "role"]
    placed = [roles(emit(heads, levels_used(other)), i) for i, (heads, other) in enumerate(((r, s), (s, r)))]
    left, right = (_side(x, p).withColumnsRenamed({p + k: k for k in keys}).repartition(parts, *keys) for x, p in zip(placed, ("r_", "s_"), strict=True))
    met = left.join(right, keys).where(overlap())
    return met.where(F.expr("tile = shiftright(greatest(r_lo, s_lo), level)")).drop(*keys)
