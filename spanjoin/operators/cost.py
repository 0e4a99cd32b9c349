"""Estimated cost of joining a container: hull tests, and opening bitmaps of the share that passes them.

What it takes to fetch and open a bitmap is read off a look-up table for its packer, by the length of the byte sequence,
with straight lines between the points and beyond the last. One unit is ``UNIT`` seconds, about one page from a disk.
"""

from __future__ import annotations

import time
from bisect import bisect_right
from collections.abc import Callable, Sequence
from dataclasses import dataclass
from functools import cached_property
from statistics import median

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import packers
from .stats import Distribution

PAGE = 8192
UNIT = 1e-4
#: Fixed default: the cost of one hull test, which ``calibrate_cf`` measured at 30 nanoseconds of one core.
C_F = 0.0003


def _literal(x: float) -> str:
    """A double, also where the engine would read a plain fraction as a decimal."""
    return repr(x) if "e" in repr(x) else f"{x!r}e0"


@dataclass(frozen=True)
class Curve:
    """A look-up table: length of the byte sequence, pages read, and units spent on opening."""

    packer: str
    points: tuple[tuple[int, float, float], ...]

    def __post_init__(self) -> None:
        lengths = [n for n, _, _ in self.points]
        if len(lengths) < 2 or lengths != sorted(set(lengths)):
            raise ValueError("a curve needs two points or more, of rising length")

    @cached_property
    def _lines(self) -> list[tuple[int, float, float, float, float]]:
        """Start, pages and their slope, units and their slope of each piece."""
        return [(a[0], a[1], (b[1] - a[1]) / (b[0] - a[0]), a[2], (b[2] - a[2]) / (b[0] - a[0])) for a, b in zip(self.points, self.points[1:], strict=False)]

    @cached_property
    def _starts(self) -> list[int]:
        return [x[0] for x in self._lines][1:]

    def parts(self, n_bytes: int) -> tuple[float, float]:
        """Pages and units."""
        start, io, io_slope, cpu, cpu_slope = self._lines[bisect_right(self._starts, n_bytes)]
        return io + (n_bytes - start) * io_slope, cpu + (n_bytes - start) * cpu_slope

    @cached_property
    def _sums(self) -> list[tuple[int, float, float]]:
        return [(start, io + cpu, a + b) for start, io, a, cpu, b in self._lines]

    def cost(self, n_bytes: int) -> float:
        start, at, slope = self._sums[bisect_right(self._starts, n_bytes)]
        return at + (n_bytes - start) * slope

    def column(self, n_bytes: Column) -> Column:
        out = None
        for start, at, slope in self._sums:
            piece = F.lit(at) + (n_bytes - start).cast("double") * F.lit(slope)
            out = piece if out is None else F.when(n_bytes >= start, piece).otherwise(out)
        return out

    def sql(self, n_bytes: str) -> str:
        pieces = [(start, f"{_literal(at)} + CAST(({n_bytes}) - {start} AS DOUBLE) * {_literal(slope)}") for start, at, slope in self._sums]
        cases = " ".join(f"WHEN ({n_bytes}) >= {start} THEN {piece}" for start, piece in reversed(pieces[1:]))
        return f"(CASE {cases} ELSE {pieces[0][1]} END)" if cases else f"({pieces[0][1]})"

    @staticmethod
    def fitted(packer: str, measured: Sequence[tuple[int, int, float]], unit: float = UNIT) -> Curve:
        """From measured lengths, packed lengths and seconds: the medians by octave, never falling."""
        octaves: dict[int, list[tuple[int, int, float]]] = {}
        for x in measured:
            octaves.setdefault(x[0].bit_length(), []).append(x)
        points, io, cpu = [], 1.0, 0.0
        for _, own in sorted(octaves.items()):
            io = max(io, median(-(-x[1] // PAGE) for x in own))
            cpu = max(cpu, median(x[2] for x in own) / unit)
            points.append((int(median(x[0] for x in own)), float(io), round(cpu, 6)))
        if len(points) < 2:
            n, io, cpu = points[0] if points else (1, 1.0, 0.0)
            points = [(n, io, cpu), (2 * n, max(io, 2.0 * n / PAGE if packer == "raw" else io), 2 * cpu)]
        return Curve(packer, tuple(points))


# Medians that ``calibrate`` measured over S's bitmaps of the fine workloads at sf0.01 (gap limits 0 to none),
# rounded, so that covers can be reproduced.
CURVES = {
    "raw": Curve("raw", ((1, 1.0, 0.001), (4096, 1.0, 0.001), (10402, 2.0, 0.001), (65536, 8.0, 0.001), (1048576, 128.0, 0.001), (16777216, 2048.0, 0.001))),
    "bz2": Curve("bz2", ((1, 1.0, 0.016), (1024, 1.0, 0.045), (8192, 1.0, 0.22), (65536, 1.0, 1.55), (1048576, 1.0, 25.4), (16777216, 1.0, 385.0))),
    "gaplz": Curve("gaplz", ((1, 1.0, 0.002), (1024, 1.0, 0.034), (8192, 1.0, 0.04), (65536, 1.0, 0.117), (1048576, 1.0, 2.7), (16777216, 1.0, 48.0))),
    "zlib": Curve("zlib", ((1, 1.0, 0.004), (1024, 1.0, 0.013), (8192, 1.0, 0.062), (65536, 1.0, 0.39), (1048576, 1.0, 5.9), (16777216, 3.0, 127.0))),
}


def n_bytes(lo: Column, hi: Column) -> Column:
    return F.shiftright(hi, 3) - F.shiftright(lo, 3) + 1


def curve_table(spark: SparkSession, curves: dict[str, Curve] | None = None) -> DataFrame:
    """The points as rows."""
    rows = [(p, *x) for p, c in (curves or CURVES).items() for x in c.points]
    return spark.createDataFrame(rows, "packer string, n_bytes long, cost_io double, cost_cpu double")


def curves_of(table: DataFrame) -> dict[str, Curve]:
    """The curves that rows like those of ``curve_table`` stand for."""
    found: dict[str, list] = {}
    for x in table.orderBy("packer", "n_bytes").collect():
        found.setdefault(x.packer, []).append((x.n_bytes, x.cost_io, x.cost_cpu))
    return {p: Curve(p, tuple(x)) for p, x in found.items()}


def eval_cost(length: Column, curve: Curve) -> Column:
    return curve.column(length)


def filter_cost(n_t: Column, c_f: float = C_F) -> Column:
    return n_t * c_f


def refine_cost(n_t: Column, sigma: Column, evaluation: Column) -> Column:
    return n_t * sigma * evaluation


def join_cost(n_t: Column, sigma: Column, evaluation: Column, c_f: float = C_F) -> Column:
    return n_t * (c_f + sigma * evaluation)


@dataclass(frozen=True)
class CostModel:
    """What the grouper needs to price a container; the partner's number of containers cancels out of its test."""

    distribution: Distribution
    curve: Curve
    c_f: float = C_F

    @staticmethod
    def of(q: list[int], packer: str = "gaplz", c_f: float = C_F, overlap: str = "continuous", curve: Curve | None = None) -> CostModel:
        return CostModel(Distribution(q, overlap), curve or CURVES[packer], c_f)

    def price(self, lo: int, hi: int) -> float:
        return self.c_f + float(self.distribution.selectivity(lo, hi)) * self.curve.cost(hi // 8 - lo // 8 + 1)

    def pricer(self, lo: np.ndarray, hi: np.ndarray) -> Callable[[int, int], float]:
        """The price of the container from span s to span e, with all that depends on one span worked out beforehand."""
        below, upto = self.distribution.ends(lo, hi)
        first, last = (lo >> 3).tolist(), ((hi >> 3) + 1).tolist()
        c_f, cost, v = self.c_f, self.curve.cost, max(self.distribution.v, 1)
        (x0, j0), (x1, j1) = ((a.tolist(), b.tolist()) for a, b in (below, upto))

        def price(s: int, e: int) -> float:
            return c_f + ((x1[e] - x0[s]) + (j1[e] - j0[s])) / v * cost(last[e] - first[s])

        return price


def calibrate(packer: str, samples: Sequence[bytes], repeats: int = 3) -> list[tuple[int, int, float]]:
    """Byte length, packed length and best unpacking time in seconds of each sample, on this machine."""
    out = []
    for raw in samples:
        packed, best = packers.pack(packer, raw), float("inf")
        for _ in range(repeats):
            start = time.perf_counter()
            packers.unpack(packer, packed, len(raw))
            best = min(best, time.perf_counter() - start)
        out.append((len(raw), len(packed), best))
    return sorted(out)


def calibrate_cf(run: Callable[[], int]) -> float:
    """Seconds for each hull test, given a function that runs some and returns how many."""
    start = time.perf_counter()
    n = run()
    return (time.perf_counter() - start) / max(n, 1)
