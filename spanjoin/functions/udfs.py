"""Arrow functions over containers' bitmaps, for DataFrames and SQL."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf

from ..operators.certainty import decided_arrays
from . import bitmap, packers

SPANS = T.ArrayType(T.StructType([T.StructField("lo", T.LongType()), T.StructField("hi", T.LongType())]))
ARROW_SPANS = pa.list_(pa.struct([("lo", pa.int64()), ("hi", pa.int64())]))

#: Pairs of containers of two covers up to which rows are held against each other together, such pairs at a time, and bytes of bitmaps opened at a time.
SHORT, CROSSED, OPENED = 64, 1 << 18, 8 << 20


def _spans(lo: np.ndarray, hi: np.ndarray) -> list[dict[str, int]]:
    return [{"lo": a, "hi": b} for a, b in zip(lo.tolist(), hi.tolist(), strict=True)]


@arrow_udf(T.BinaryType())
def pack_blob(packer: pa.Array, raw: pa.Array) -> pa.Array:
    return pa.array([None if x is None else packers.pack(p, x) for p, x in zip(packer.to_pylist(), raw.to_pylist(), strict=True)], pa.binary())


@arrow_udf(T.BinaryType())
def unpack_blob(packer: pa.Array, raw_len: pa.Array, blob: pa.Array) -> pa.Array:
    return pa.array([None if x is None else packers.unpack(p, x, n) for p, n, x in zip(packer.to_pylist(), raw_len.to_pylist(), blob.to_pylist(), strict=True)], pa.binary())


@arrow_udf(T.BinaryType())
def bitmap_of(spans: pa.Array) -> pa.Array:
    """The bitmap of an ascending array of spans."""
    return pa.array([None if not x.is_valid else bitmap.encode(x.values.field("lo").to_numpy(), x.values.field("hi").to_numpy()) for x in spans], pa.binary())


@arrow_udf(SPANS)
def bitmap_spans(lo: pa.Array, packer: pa.Array, raw_len: pa.Array, blob: pa.Array) -> pa.Array:
    rows = zip(lo.to_pylist(), packer.to_pylist(), raw_len.to_pylist(), blob.to_pylist(), strict=True)
    return pa.array([_spans(*bitmap.decode(a, packers.unpack(p, x, n))) for a, p, n, x in rows], ARROW_SPANS)


@arrow_udf(T.BooleanType())
def bitmap_and(lo_a: pa.Array, a: pa.Array, lo_b: pa.Array, b: pa.Array) -> pa.Array:
    return pa.array([bitmap.intersect(*x) for x in zip(lo_a.to_pylist(), a.to_pylist(), lo_b.to_pylist(), b.to_pylist(), strict=True)], pa.bool_())


def _surely(a: dict, b: dict) -> bool:
    """The tests of ``operators.certainty`` on two containers whose hulls overlap."""
    overlap = min(a["hi"], b["hi"]) - max(a["lo"], b["lo"]) + 1
    if a["n_white"] + b["n_white"] < overlap or a["lo"] in (b["lo"], b["hi"]) or a["hi"] in (b["lo"], b["hi"]):
        return True
    return any(x["n_white"] == 0 and (x["hi"] - x["lo"] + 1 > y["gap"] or x["lo"] <= y["lo"] <= x["hi"] or x["lo"] <= y["hi"] <= x["hi"]) for x, y in ((a, b), (b, a)))


def _pairs(a: list[dict], b: list[dict]) -> list[tuple[int, int]]:
    """Containers of two ascending covers whose hulls overlap."""
    i = j = 0
    out = []
    while i < len(a) and j < len(b):
        if a[i]["lo"] <= b[j]["hi"] and b[j]["lo"] <= a[i]["hi"]:
            out.append((i, j))
        if a[i]["hi"] <= b[j]["hi"]:
            i += 1
        else:
            j += 1
    return out


def _hit(a: list[dict], b: list[dict]) -> bool:
    """All pairs' heads first; then bitmaps, the densest pair first, each unpacked once."""
    met = _pairs(a, b)
    if any(_surely(a[i], b[j]) for i, j in met):
        return True
    raw: dict[tuple[int, int], bytes] = {}

    def opened(side: int, cover: list[dict], i: int) -> bytes:
        if (side, i) not in raw:
            c = cover[i]
            raw[side, i] = packers.unpack(c["packer"], c["blob"], c["raw_len"])
        return raw[side, i]

    for i, j in sorted(met, key=lambda x: -a[x[0]]["density"] * b[x[1]]["density"]):
        if bitmap.intersect(a[i]["lo"], opened(0, a, i), b[j]["lo"], opened(1, b, j)):
            return True
    return False


def _bytes(rows: pa.StructArray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The opened bitmaps of the containers ``at``: bytes, where each starts, and its first byte's number."""
    own, place = np.unique(at, return_inverse=True)
    packed = [rows.field(n).take(pa.array(own)) for n in ("packer", "blob", "raw_len")]
    if pc.all(pc.equal(packed[0], "raw")).as_py():
        length, raw = pc.binary_length(packed[1]).to_numpy(), b"".join(packed[1].to_pylist())
    else:
        opened = [packers.unpack(*x) for x in zip(*(c.to_pylist() for c in packed), strict=True)]
        length, raw = np.array([len(x) for x in opened], np.int64), b"".join(opened)
    ends = np.cumsum(length, dtype=np.int64)
    return np.frombuffer(raw, np.uint8), (ends - length)[place], rows.field("lo").to_numpy()[at] >> 3


def _share(a: pa.StructArray, i: np.ndarray, b: pa.StructArray, j: np.ndarray) -> np.ndarray:
    """``bitmap.intersect`` of many pairs of containers whose hulls overlap, over the bytes that both have."""
    (raw_a, at_a, first_a), (raw_b, at_b, first_b) = _bytes(a, i), _bytes(b, j)
    start = np.maximum(first_a, first_b)
    n = np.minimum(a.field("hi").to_numpy()[i] >> 3, b.field("hi").to_numpy()[j] >> 3) - start + 1
    own = np.repeat(np.arange(len(i)), n)
    k = np.arange(len(own)) - np.repeat(np.cumsum(n) - n, n)
    both = raw_a[(at_a + start - first_a)[own] + k] & raw_b[(at_b + start - first_b)[own] + k]
    hit = np.zeros(len(i), bool)
    hit[own[both != 0]] = True
    return hit


def _runs(size: np.ndarray, most: int) -> Iterator[slice]:
    """Neighbours whose sizes are ``most`` together, one at least."""
    work, at = np.cumsum(size), 0
    while at < len(size):
        n = max(1, int(np.searchsorted(work, (work[at - 1] if at else 0) + most, side="right")) - at)
        yield slice(at, at + n)
        at += n


def _hits(a: pa.ListArray, b: pa.ListArray, rows: np.ndarray) -> np.ndarray:
    """Places, among ``rows``, of the rows of which ``_hit`` is true: all pairs' heads first, then the densest pair of each row that is open, then the others."""
    starts, sizes = zip(*((x.offsets.to_numpy()[:-1].astype(np.int64)[rows], np.diff(x.offsets.to_numpy())[rows].astype(np.int64)) for x in (a, b)), strict=True)
    a, b = a.values, b.values
    head = [{c: x.field(c).to_numpy() for c in ("lo", "hi", "n_white", "gap", "density")} for x in (a, b)]
    n = sizes[0] * sizes[1]
    row = np.repeat(np.arange(len(rows)), n)
    k = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
    i, j = starts[0][row] + k // sizes[1][row], starts[1][row] + k % sizes[1][row]
    met = (head[0]["lo"][i] <= head[1]["hi"][j]) & (head[1]["lo"][j] <= head[0]["hi"][i])
    row, i, j = row[met], i[met], j[met]
    hit = np.zeros(len(rows), bool)
    hit[row[decided_arrays({c: x[i] for c, x in head[0].items()}, {c: x[j] for c, x in head[1].items()})]] = True
    left = np.flatnonzero(~hit[row])
    order = left[np.lexsort((-head[0]["density"][i[left]] * head[1]["density"][j[left]], row[left]))]
    first = np.append(True, np.diff(row[order]) != 0)[: len(order)]
    for turn in (order[first], order[~first]):
        turn = turn[~hit[row[turn]]]
        for some in _runs((head[0]["hi"][i[turn]] >> 3) - (head[0]["lo"][i[turn]] >> 3) + (head[1]["hi"][j[turn]] >> 3) - (head[1]["lo"][j[turn]] >> 3) + 2, OPENED):
            own = turn[some]
            own = own[~hit[row[own]]]
            hit[row[own[_share(a, i[own], b, j[own])]]] = True
    return hit


@arrow_udf(T.BooleanType())
def covers_hit(a: pa.Array, b: pa.Array) -> pa.Array:
    """Whether two nested covers (structs of a head, ``packer``, ``raw_len`` and ``blob``, ascending) share a cell.

    Short covers are held against each other many rows at a time, container by container; long ones row by row, in one pass.
    """
    n = np.diff(a.offsets.to_numpy()).astype(np.int64) * np.diff(b.offsets.to_numpy())
    out, short = np.zeros(len(n), bool), np.flatnonzero(n <= SHORT)
    for some in _runs(n[short], CROSSED):
        out[short[some]] = _hits(a, b, short[some])
    for k in np.flatnonzero(n > SHORT).tolist():
        out[k] = _hit(a[k].as_py(), b[k].as_py())
    return pa.array(out)
