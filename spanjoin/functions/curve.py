"""Z-order numbering of grid cells, and rasterising of boxes."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: dims x bits at most, so that numbers stay clear of the sign bit and of overflowing shifts.
MOST_BITS = 62


def _check(dims: int, bits: int) -> None:
    if dims not in (1, 2, 3) or bits < 1 or dims * bits > MOST_BITS:
        raise ValueError(f"dims in 1..3 and dims * bits <= {MOST_BITS} are supported, not {dims} * {bits}")


def z_encode(*axes: Column | str, bits: int) -> Column:
    """Interleave the axes' bits, the first axis lowest. One axis is its own number."""
    _check(len(axes), bits)
    axes = [F.col(a) if isinstance(a, str) else a for a in axes]
    if len(axes) == 1:
        return axes[0].cast("bigint")
    out = F.lit(0).cast("bigint")
    for i, axis in enumerate(axes):
        axis = axis.cast("bigint")
        for b in range(bits):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(axis, b).bitwiseAND(F.lit(1).cast("bigint")), len(axes) * b + i))
    return out


def z_decode(z: Column | str, dims: int, bits: int) -> list[Column]:
    _check(dims, bits)
    z = F.col(z) if isinstance(z, str) else z
    out = []
    for i in range(dims):
        axis = F.lit(0).cast("bigint")
        for b in range(bits):
            axis = axis.bitwiseOR(F.shiftleft(F.shiftright(z, dims * b + i).bitwiseAND(F.lit(1).cast("bigint")), b))
        out.append(axis)
    return out


def box_cells(df: DataFrame, keys: Sequence[str], lows: Sequence[str], sizes: Sequence[Column | int], bits: int, keep: Column | None = None) -> DataFrame:
    """Distinct ``keys`` and ``z`` of every cell in each row's box. ``keep`` may use the offsets ``d0``, ``d1``, ``d2``."""
    out = df
    for i, size in enumerate(sizes):
        last = (size if isinstance(size, Column) else F.lit(size)) - 1
        out = out.withColumn(f"d{i}", F.explode(F.sequence(F.lit(0).cast("bigint"), last.cast("bigint"))))
    if keep is not None:
        out = out.where(keep)
    z = z_encode(*[F.col(low) + F.col(f"d{i}") for i, low in enumerate(lows)], bits=bits)
    # dealt by the last key, the object's id, before the duplicates go, so that spans need no further shuffle, within one class or by both
    return out.select(*keys, z.alias("z")).repartition(keys[-1]).distinct()


def dyadic_spans(lows: Sequence[int], sizes: Sequence[int], bits: int) -> list[tuple[int, int]]:
    """Spans of one box, by halving the space: a part wholly inside is one run, so no cell is listed."""
    dims = len(lows)
    _check(dims, bits)
    highs = [low + size - 1 for low, size in zip(lows, sizes, strict=True)]
    out: list[tuple[int, int]] = []
    open_ = [(0, bits, (0,) * dims)]
    while open_:
        z, level, corner = open_.pop()
        side = 1 << level
        if any(c > high or c + side - 1 < low for c, low, high in zip(corner, lows, highs, strict=True)):
            continue
        if level == 0 or all(low <= c and c + side - 1 <= high for c, low, high in zip(corner, lows, highs, strict=True)):
            last = z + (1 << dims * level) - 1
            if out and out[-1][1] + 1 == z:
                out[-1] = (out[-1][0], last)
            else:
                out.append((z, last))
            continue
        half = side >> 1
        for child in range((1 << dims) - 1, -1, -1):  # the stack turns them round
            open_.append((z + (child << dims * (level - 1)), level - 1, tuple(c + half * (child >> i & 1) for i, c in enumerate(corner))))
    return out


def _spread(axis: np.ndarray, dims: int, bits: int) -> np.ndarray:
    """The lowest ``bits`` bits of each number, ``dims`` places apart."""
    table = np.zeros(1 << 10, np.int64)
    for b in range(10):
        table |= (np.arange(1 << 10) >> b & 1) << dims * b
    out = np.zeros(len(axis), np.int64)
    for at in range(0, bits, 10):
        out |= table[axis >> at & (1 << min(10, bits - at)) - 1] << dims * at
    return out


def box_pieces(lows: Sequence[np.ndarray], highs: Sequence[np.ndarray], bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Place of the box, first and last cell of dyadic runs that make up all boxes, in no order; ``dyadic_spans`` for many boxes at a time."""
    dims = len(lows)
    _check(dims, bits)
    longest = max((int((b - a).max(initial=0)) for a, b in zip(lows, highs, strict=True)), default=0)
    level = min(bits, longest.bit_length())
    first = [a >> level for a in lows]
    many = [np.maximum((b >> level) - f + 1, 0) for b, f in zip(highs, first, strict=True)]
    total = np.prod(many, axis=0)
    own = np.repeat(np.arange(len(total)), total)
    nth, node = np.arange(len(own)) - np.repeat(np.cumsum(total) - total, total), []
    for f, m in zip(first, many, strict=True):
        node.append(f[own] + nth % m[own])
        nth //= m[own]
    out = []
    while True:
        met, inside = np.ones(len(own), bool), np.ones(len(own), bool)
        for x, a, b in zip(node, lows, highs, strict=True):
            start, low, high = x << level, a[own], b[own]
            last = start + ((1 << level) - 1)
            met &= (start <= high) & (last >= low)
            inside &= (low <= start) & (last <= high)
        inside &= met
        z = np.zeros(int(inside.sum()), np.int64)
        for i, x in enumerate(node):
            z |= _spread(x[inside], dims, bits - level) << i
        out.append((own[inside], z << dims * level, (z + 1 << dims * level) - 1))
        met &= ~inside
        if not level or not met.any():
            return tuple(np.concatenate(x) for x in zip(*out, strict=True))
        level, children = level - 1, np.arange(1 << dims)
        own = np.repeat(own[met], 1 << dims)
        node = [np.repeat(x[met] << 1, 1 << dims) + np.tile(children >> i & 1, int(met.sum())) for i, x in enumerate(node)]


def box_spans(df: DataFrame, keys: Sequence[str], lows: Sequence[str], sizes: Sequence[str], bits: int) -> DataFrame:
    """``keys``, ``lo``, ``hi`` of each row's box without going through cells. Boxes of one object may still overlap."""
    rows = df.select(*keys, *[F.col(c).cast("bigint").alias(f"a{i}") for i, c in enumerate(lows)], *[F.col(c).cast("bigint").alias(f"s{i}") for i, c in enumerate(sizes)])
    schema = rows.select(*keys).schema.add("lo", "long").add("hi", "long")
    dims = len(lows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            corner = list(zip(*[batch.column(f"a{i}").to_pylist() for i in range(dims)], strict=True))
            size = list(zip(*[batch.column(f"s{i}").to_pylist() for i in range(dims)], strict=True))
            found = [dyadic_spans(c, s, bits) for c, s in zip(corner, size, strict=True)]
            take = pa.array(np.repeat(np.arange(len(found)), [len(x) for x in found]))
            flat = np.array([x for own in found for x in own], np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([*[batch.column(k).take(take) for k in keys], pa.array(flat[:, 0]), pa.array(flat[:, 1])], schema.names)

    return rows.mapInArrow(run, schema)
