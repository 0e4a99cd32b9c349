"""Spans (runs of consecutive cells) of objects, and descriptions of containers made of them."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.curve import box_pieces

KEYS = ("cls", "id")
#: Faces of boxes, in cells, that are looked at together.
FACES = 1 << 19


def coalesce(cells: DataFrame, keys: Sequence[str] = KEYS, block_bits: int | None = None) -> DataFrame:
    """``keys``, ``lo``, ``hi``: the runs of each object's cells, which may repeat.

    With ``block_bits``, runs are formed within blocks of the curve first and joined over the seams afterwards, so that
    one huge object is spread over tasks while it is still cells.
    """
    part = [*keys] if block_bits is None else [*keys, F.shiftright("z", block_bits)]
    numbered = cells.withColumn("run", F.col("z") - F.dense_rank().over(Window.partitionBy(*part).orderBy("z")))
    by = [*keys, "run"] if block_bits is None else [*keys, F.shiftright("z", block_bits).alias("block"), "run"]
    found = numbered.groupBy(*by).agg(F.min("z").alias("lo"), F.max("z").alias("hi")).select(*keys, "lo", "hi")
    return found if block_bits is None else normalise(found, keys)


def merged(own: np.ndarray, lo: np.ndarray, hi: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Spans of each owner, in order; those that overlap or touch are one. Owner and cell, of ``bits`` bits, fit into 63 together."""
    lo, hi = own << bits | lo, own << bits | hi
    order = np.argsort(lo)
    lo, reach = lo[order], np.maximum.accumulate(hi[order])
    cut = np.flatnonzero((lo[1:] > reach[:-1] + 1) | (lo[1:] >> bits != reach[:-1] >> bits)) + 1
    lo, hi, cells = lo[np.concatenate([[0], cut])], reach[np.concatenate([cut - 1, [len(reach) - 1]])], (1 << bits) - 1
    return lo >> bits, lo & cells, hi & cells


def coalesce_boxes(boxes: DataFrame, keys: Sequence[str], dims: int, bits: int) -> DataFrame:
    """``keys``, ``lo``, ``hi``: the runs of the cells of each object's boxes, which may overlap, without a row for any cell.

    ``boxes``: ``keys``, whose last is the object's id, lowest cells ``a0``, ``a1``.. and sizes ``s0``, ``s1``..; a box with a null has no
    cells. Boxes are dealt by the id; each is parted into dyadic runs, and an object's runs are merged.
    """
    numbers = [f"{c}{i}" for c in "as" for i in range(dims)]
    rows = boxes.select(*keys, *[F.col(c).cast("bigint").alias(c) for c in numbers]).dropna(subset=[*keys, *numbers])
    schema = rows.select(*keys).schema.add("lo", "long").add("hi", "long")
    most = 1 << min(62 - dims * bits, 20)  # objects at a time

    def parts(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        """Runs of boxes with a bounded number of cells on their faces."""
        size = [np.maximum(batch.column(f"s{i}").to_numpy(), 1).astype(np.float64) for i in range(dims)]
        faces = np.cumsum(sum(np.prod([x for k, x in enumerate(size) if k != i], axis=0) * np.ones(batch.num_rows) for i in range(dims)))
        at = 0
        while at < batch.num_rows:
            n = max(1, min(int(np.searchsorted(faces, (faces[at - 1] if at else 0) + FACES, side="right")) - at, max(1, most - 2)))
            yield batch.slice(at, n)
            at += n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, key = [], None  # spans of the object that may go on

        def given(own: pa.Table, at: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> pa.RecordBatch:
            take = pa.array(at)
            return pa.RecordBatch.from_arrays([*[own.column(k).take(take) for k in keys], pa.array(lo), pa.array(hi)], schema.names)

        for whole in batches:
            for batch in parts(whole):
                columns = [batch.column(k).to_numpy(zero_copy_only=False) for k in keys]
                new = np.zeros(batch.num_rows, bool)
                for c in columns:
                    new[1:] |= c[1:] != c[:-1]
                start = np.concatenate([[0], np.flatnonzero(new)])
                low, size = ([batch.column(f"{c}{i}").to_numpy() for i in range(dims)] for c in "as")
                box, lo, hi = box_pieces(low, [a + n - 1 for a, n in zip(low, size, strict=True)], bits)
                own, ids = np.cumsum(new)[box], batch.select(list(keys)).take(pa.array(start))
                if held and key.equals(ids.slice(0, 1)):
                    if len(start) == 1:
                        held.append(merged(own, lo, hi, dims * bits)[1:] if len(lo) else (lo, hi))
                        continue
                elif held:
                    own, ids = own + 1, pa.Table.from_batches([key, ids]).combine_chunks().to_batches()[0]
                if held:
                    own = np.concatenate([np.zeros(sum(len(x) for x, _ in held), np.int64), own])
                    lo, hi = (np.concatenate([*[x[i] for x in held], y]) for i, y in ((0, lo), (1, hi)))
                key = ids.slice(ids.num_rows - 1, 1)
                if not len(lo):
                    held = [(lo, hi)]
                    continue
                own, lo, hi = merged(own, lo, hi, dims * bits)
                upto = int(np.searchsorted(own, ids.num_rows - 1))
                held = [(lo[upto:], hi[upto:])]
                if upto:
                    yield given(ids, own[:upto], lo[:upto], hi[:upto])
        if sum(len(x) for x, _ in held):
            lo, hi = (np.concatenate([x[i] for x in held]) for i in (0, 1))
            own, lo, hi = merged(np.zeros(len(lo), np.int64), lo, hi, dims * bits)
            yield given(key, own, lo, hi)

    parted = int(boxes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(parted, keys[-1]).sortWithinPartitions(keys[-1], *keys[:-1]).mapInArrow(run, schema)


def normalise(spans: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Merge spans that overlap or touch."""
    order = Window.partitionBy(*keys).orderBy("lo", "hi")
    reach = F.max("hi").over(order.rowsBetween(Window.unboundedPreceding, -1))
    cut = F.when(reach.isNull() | (F.col("lo") > reach + 1), 1).otherwise(0)
    numbered = spans.withColumn("cut", cut).withColumn("run", F.sum("cut").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy(*keys, "run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).select(*keys, "lo", "hi")


def with_gap(spans: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """``before``: the white cells between a span and the one ahead of it; null for the first."""
    return spans.withColumn("before", F.col("lo") - F.lag("hi").over(Window.partitionBy(*keys).orderBy("lo")) - 1)


def c_length(lo: Column, hi: Column) -> Column:
    return hi - lo + 1


def c_card(spans: Column) -> Column:
    return F.size(spans)


def c_black(spans: Column) -> Column:
    return F.aggregate(spans, F.lit(0).cast("bigint"), lambda n, s: n + s["hi"] - s["lo"] + 1)


def c_hull(spans: Column) -> Column:
    """``spans`` ascend."""
    return F.struct(F.element_at(spans, 1)["lo"].alias("lo"), F.element_at(spans, -1)["hi"].alias("hi"))


def c_white(spans: Column) -> Column:
    return c_length(c_hull(spans)["lo"], c_hull(spans)["hi"]) - c_black(spans)


def c_density(spans: Column) -> Column:
    return c_black(spans) / c_length(c_hull(spans)["lo"], c_hull(spans)["hi"])


def c_gap(spans: Column) -> Column:
    """The most white cells between neighbouring spans; 0 for a single one."""
    ahead, behind = F.slice(spans, 2, F.greatest(F.size(spans) - 1, F.lit(0))), F.slice(spans, 1, F.greatest(F.size(spans) - 1, F.lit(0)))
    gaps = F.zip_with(ahead, behind, lambda a, b: a["lo"] - b["hi"] - 1)
    return F.coalesce(F.array_max(gaps), F.lit(0).cast("bigint"))


def describe(spans: Column) -> Column:
    """All container operators of one nested value, as a struct."""
    hull = c_hull(spans)
    return F.struct(hull["lo"].alias("lo"), hull["hi"].alias("hi"), c_black(spans).alias("n_black"), c_white(spans).alias("n_white"), c_gap(spans).alias("gap"), c_card(spans).cast("bigint").alias("n_spans"), c_density(spans).alias("density"))


def aggregate_heads(grouped: DataFrame, keys: Sequence[str] = KEYS, nested: bool = False) -> DataFrame:
    """Heads of containers from spans with ``seq`` and ``before``; ``nested`` keeps the spans as an ascending array."""
    inner = F.when(F.col("first_of_container"), None).otherwise(F.col("before"))
    aggs = [
        F.min("lo").alias("lo"),
        F.max("hi").alias("hi"),
        F.sum(F.col("hi") - F.col("lo") + 1).alias("n_black"),
        F.count("*").alias("n_spans"),
        F.coalesce(F.max(inner), F.lit(0).cast("bigint")).alias("gap"),
    ]
    if nested:
        aggs.append(F.array_sort(F.collect_list(F.struct("lo", "hi"))).alias("spans"))
    out = grouped.groupBy(*keys, "seq").agg(*aggs)
    length = F.col("hi") - F.col("lo") + 1
    return out.select(*keys, F.col("seq").cast("int").alias("seq"), "lo", "hi", "n_black", (length - F.col("n_black")).alias("n_white"), "gap", "n_spans", (F.col("n_black") / length).alias("density"), *(["spans"] if nested else []))
