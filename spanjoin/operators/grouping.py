"""Groupers: they fuse an object's spans into containers. All give heads, and with ``nested`` the spans too."""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .cost import CostModel
from .spans import KEYS, aggregate_heads, with_gap

SPANS = T.ArrayType(T.StructType([T.StructField("lo", T.LongType()), T.StructField("hi", T.LongType())]))
HEAD = [("seq", T.IntegerType()), ("lo", T.LongType()), ("hi", T.LongType()), ("n_black", T.LongType()), ("n_white", T.LongType()), ("gap", T.LongType()), ("n_spans", T.LongType()), ("density", T.DoubleType())]


def _numbered(spans: DataFrame, keys: Sequence[str], cut) -> DataFrame:
    order = Window.partitionBy(*keys).orderBy("lo")
    seq = F.sum(F.when(cut, 1).otherwise(0)).over(order.rowsBetween(Window.unboundedPreceding, 0))
    return spans.withColumn("first_of_container", cut | F.col("before").isNull()).withColumn("seq", seq)


def gap_group(spans: DataFrame, max_gap: int | None, keys: Sequence[str] = KEYS, nested: bool = False) -> DataFrame:
    """The fewest containers without an inner gap above ``max_gap`` (None: no limit)."""
    if max_gap is None:
        return hull_group(spans, keys, nested)
    cut = F.coalesce(F.col("before") > max_gap, F.lit(False))
    return aggregate_heads(_numbered(with_gap(spans, keys), keys, cut), keys, nested)


def hull_group(spans: DataFrame, keys: Sequence[str] = KEYS, nested: bool = False) -> DataFrame:
    """One container for each object."""
    marked = with_gap(spans, keys).withColumn("first_of_container", F.col("before").isNull()).withColumn("seq", F.lit(0))
    return aggregate_heads(marked, keys, nested)


def black_group(spans: DataFrame, keys: Sequence[str] = KEYS, nested: bool = False) -> DataFrame:
    """One container for each span."""
    return gap_group(spans, 0, keys, nested)


def size_bound(spans: DataFrame, k: int, keys: Sequence[str] = KEYS, nested: bool = False) -> DataFrame:
    """``k`` containers at most: cut at the k - 1 largest gaps, leftmost first among equals."""
    gapped = with_gap(spans, keys)
    rank = F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc_nulls_last("before"), "lo"))
    ranked = gapped.withColumn("cut", F.col("before").isNotNull() & (rank < k))
    return aggregate_heads(_numbered(ranked, keys, F.col("cut")), keys, nested)


def gap_tree(lo: Sequence[int], hi: Sequence[int]) -> tuple[list[int], list[int], int]:
    """The tree of cuts: left and right child of each gap, and the root; larger gaps above, leftmost above equals."""
    n = len(lo) - 1
    left, right, stack = [-1] * n, [-1] * n, []
    gap = [lo[i + 1] - hi[i] for i in range(n)]
    for i in range(n):
        last = -1
        while stack and gap[stack[-1]] < gap[i]:
            last = stack.pop()
        left[i] = last
        if stack:
            right[stack[-1]] = i
        stack.append(i)
    return left, right, stack[0] if stack else -1


def cost_cuts(lo: Sequence[int], hi: Sequence[int], model: CostModel) -> list[int]:
    """Places to cut (after span i): from the top, cut at the largest gap while both parts together are cheaper."""
    left, right, root = gap_tree(lo, hi)
    price, cuts = model.pricer(np.asarray(lo, np.int64), np.asarray(hi, np.int64)), []
    open_ = [(root, 0, len(lo) - 1, price(0, len(lo) - 1))]
    while open_:
        g, s, e, whole = open_.pop()
        if g < 0:
            continue
        a, b = price(s, g), price(g + 1, e)
        if a + b < whole:
            cuts.append(g)
            open_.append((left[g], s, g, a))
            open_.append((right[g], g + 1, e, b))
    return sorted(cuts)


def error_cuts(lo: Sequence[int], hi: Sequence[int], eps: float) -> list[int]:
    """Cut the largest gap of all containers until the white share of their hulls is at most ``eps``."""
    left, right, root = gap_tree(lo, hi)
    black = sum(h - x + 1 for x, h in zip(lo, hi, strict=True))
    length, cuts = hi[-1] - lo[0] + 1, []
    open_ = [(-(lo[root + 1] - hi[root]), root)] if root >= 0 else []
    while open_ and length - black > eps * length:
        gap, g = heapq.heappop(open_)
        cuts.append(g)
        length -= -gap - 1
        for child in (left[g], right[g]):
            if child >= 0:
                heapq.heappush(open_, (-(lo[child + 1] - hi[child]), child))
    return sorted(cuts)


def capped_cuts(lo: Sequence[int], hi: Sequence[int], cuts: list[int], most_bytes: int) -> list[int]:
    """Further cuts at the largest gaps of containers whose byte sequence is above ``most_bytes``."""
    left, right, root = gap_tree(lo, hi)
    have, out = set(cuts), set(cuts)
    open_ = [(root, 0, len(lo) - 1)]
    while open_:
        g, s, e = open_.pop()
        if g < 0:
            continue
        if g in have or hi[e] // 8 - lo[s] // 8 + 1 > most_bytes:
            out.add(g)
            open_ += [(left[g], s, g), (right[g], g + 1, e)]
    return sorted(out)


def _heads(lo: np.ndarray, hi: np.ndarray, first: np.ndarray) -> dict[str, np.ndarray]:
    """Heads of the containers that start at the spans ``first``."""
    if not len(first):
        return {n: np.zeros(0, np.float64 if n == "density" else np.int64) for n, _ in HEAD[1:]}
    last = np.append(first[1:], len(lo)) - 1
    black = np.concatenate([[0], np.cumsum(hi - lo + 1)])
    inner = np.concatenate([lo[1:] - hi[:-1] - 1, [0]])
    inner[last] = 0
    n_black, length = black[last + 1] - black[first], hi[last] - lo[first] + 1
    return {
        "lo": lo[first], "hi": hi[last], "n_black": n_black, "n_white": length - n_black,
        "gap": np.maximum.reduceat(inner, first), "n_spans": last - first + 1, "density": n_black / length,
    }


def shortened(lo: np.ndarray, hi: np.ndarray, most_bytes: int, *along: np.ndarray) -> list[np.ndarray]:
    """Spans, and what goes along with them, cut at whole multiples of ``most_bytes`` where they pass one."""
    first, last = (lo >> 3) // most_bytes, (hi >> 3) // most_bytes
    many = last - first + 1
    take = np.repeat(np.arange(len(lo)), many)
    nth = np.arange(len(take)) - np.repeat(np.cumsum(many) - many, many)
    block = (first[take] + nth) * most_bytes * 8
    return [np.maximum(lo[take], block), np.minimum(hi[take], block + most_bytes * 8 - 1), *(x[take] for x in along)]


def _objects(batches: Iterator[pa.RecordBatch], keys: Sequence[str], of_span: Sequence[str]) -> Iterator[pa.RecordBatch]:
    """Rows for whole objects, with ``spans``, from spans of objects that lie together; as many at a time as a batch has."""
    held: list[pa.RecordBatch] = []  # spans of the object that may go on

    def given(rows: pa.RecordBatch, start: np.ndarray) -> pa.RecordBatch:
        spans = pa.StructArray.from_arrays([rows.column(c) for c in of_span], list(of_span))
        lists = pa.ListArray.from_arrays(pa.array(np.append(start, rows.num_rows).astype(np.int32)), spans)
        return pa.RecordBatch.from_arrays([*[rows.column(k).take(pa.array(start)) for k in keys], lists], [*keys, "spans"])

    def whole() -> pa.RecordBatch:
        return pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    for batch in batches:
        if not batch.num_rows:
            continue
        new = np.zeros(batch.num_rows, bool)
        new[0] = bool(held) and any(batch.column(k)[0] != held[-1].column(k)[-1] for k in keys)
        for k in keys:
            c = batch.column(k).to_numpy(zero_copy_only=False)
            new[1:] |= c[1:] != c[:-1]
        start = np.flatnonzero(new)
        if not len(start):
            held.append(batch)
            continue
        last = int(start[-1])
        if last:
            held.append(batch.slice(0, last))
        ahead = sum(x.num_rows for x in held) - last
        yield given(whole(), np.unique(np.concatenate([[0], start[:-1] + ahead])))
        held = [batch.slice(last)]
    if held:
        yield given(whole(), np.zeros(1, np.int64))


def cut_group(spans: DataFrame, cuts_of: Callable[..., list[int]], keys: Sequence[str] = KEYS, nested: bool = False, most_bytes: int | None = None, along: bool = False) -> DataFrame:
    """Containers of each object; ``cuts_of`` takes its spans and its keys, and its spans' ``seq`` if they have one.

    ``along``: each object's spans lie together in one task, as ``coalesce_boxes`` gives them, and are taken as they come. No container's byte sequence passes ``most_bytes``: it is cut at its largest gaps, and spans at whole multiples.
    """
    fields = [spans.schema[k] for k in keys] + [T.StructField(n, t) for n, t in HEAD] + ([T.StructField("spans", SPANS)] if nested else [])
    schema, of_span = T.StructType(fields), ["lo", "hi", *(["seq"] if "seq" in spans.columns else [])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("spans")
            ends, flat = lists.offsets.to_numpy().tolist(), lists.values
            values = [flat.field(c).to_numpy() for c in of_span]
            owners = list(zip(*(batch.column(k).to_pylist() for k in keys), strict=True))
            parts, firsts, counts, at = [], [], [], 0
            for own, s, e in zip(owners, ends, ends[1:], strict=False):
                order = np.argsort(values[0][s:e], kind="stable")
                lo, hi, *seq = (x[s:e][order] for x in values)
                if most_bytes is not None and (hi[-1] >> 3) // most_bytes != (lo[0] >> 3) // most_bytes:
                    lo, hi, *seq = shortened(lo, hi, most_bytes, *seq)
                cuts = cuts_of(lo.tolist(), hi.tolist(), *own, *(x.tolist() for x in seq))
                if most_bytes is not None and (hi[-1] >> 3) - (lo[0] >> 3) >= most_bytes:
                    cuts = capped_cuts(lo.tolist(), hi.tolist(), cuts, most_bytes)
                parts.append((lo, hi))
                firsts.append(np.array([0, *(c + 1 for c in cuts)]) + at)
                counts.append(len(cuts) + 1)
                at += len(lo)
            if not parts:
                continue
            lo, hi = (np.concatenate([x[i] for x in parts]) for i in (0, 1))
            first, counts = np.concatenate(firsts), np.array(counts)
            seq = np.arange(len(first)) - np.repeat(np.cumsum(counts) - counts, counts)
            take = pa.array(np.repeat(np.arange(len(counts)), counts))
            cols = [*[batch.column(k).take(take) for k in keys], pa.array(seq.astype(np.int32)), *map(pa.array, _heads(lo, hi, first).values())]
            if nested:
                cols.append(pa.ListArray.from_arrays(pa.array(np.append(first, len(lo)).astype(np.int32)), pa.StructArray.from_arrays([pa.array(lo), pa.array(hi)], ["lo", "hi"])))
            yield pa.RecordBatch.from_arrays(cols, schema.names)

    if along:
        return spans.select(*keys, *of_span).mapInArrow(lambda batches: run(_objects(batches, keys, of_span)), schema)
    # a row for each object, dealt as the spans are already
    return spans.groupBy(*keys).agg(F.collect_list(F.struct(*of_span)).alias("spans")).mapInArrow(run, schema)


def capped(heads: DataFrame, most_bytes: int, keys: Sequence[str] = KEYS) -> DataFrame:
    """Nested ``heads`` with every container cut to ``most_bytes``; other containers stay, but for their numbers."""
    spans = heads.select(*keys, "seq", F.explode("spans").alias("s")).select(*keys, "seq", "s.lo", "s.hi")

    def cuts(lo: list[int], hi: list[int], *rest) -> list[int]:
        seq = rest[-1]
        return [i for i in range(len(lo) - 1) if seq[i] != seq[i + 1]]

    return cut_group(spans, cuts, keys, True, most_bytes)


def cost_group(spans: DataFrame, models: dict[int, CostModel], keys: Sequence[str] = KEYS, nested: bool = False, most_bytes: int | None = None, along: bool = False) -> DataFrame:
    """The cost-based grouper; ``models`` by class, each made from the partner's quantiles."""
    return cut_group(spans, lambda lo, hi, cls, *rest: cost_cuts(lo, hi, models[cls]), keys, nested, most_bytes, along)


def error_bound(spans: DataFrame, eps: float, keys: Sequence[str] = KEYS, nested: bool = False, most_bytes: int | None = None) -> DataFrame:
    return cut_group(spans, lambda lo, hi, *key: error_cuts(lo, hi, eps), keys, nested, most_bytes)
