"""Quantile vectors of cell numbers, and the share of a relation that a hull is estimated to meet."""

from __future__ import annotations

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

V = 100
#: Buckets of the first pass, and of each interval that has to be looked at again; both bound the rows that reach the driver.
BUCKETS, FINER = 4096, 64
#: Cells that one task sorts at most.
SORTED = 1 << 18


def _targets(n: int, v: int) -> list[int]:
    """Ranks from 1: the first value, then the value at i/v of the rows, rounded up in whole numbers."""
    return [1, *((i * n + v - 1) // v for i in range(1, v + 1))]


def _counts(spans: DataFrame, bits: int, step: int) -> dict[tuple[int, int], int]:
    """Cells of ``spans`` (``iv``, the start of an interval of ``bits`` bits that holds ``lo`` and ``hi``) by interval and bucket of ``step`` bits."""
    place = F.explode(F.sequence(F.shiftright(F.col("lo") - F.col("iv"), step), F.shiftright(F.col("hi") - F.col("iv"), step)))
    cut = spans.select("iv", "lo", "hi", place.alias("b"))
    start = F.col("iv") + F.shiftleft("b", step)
    n = F.least("hi", start + ((1 << step) - 1)) - F.greatest("lo", start) + 1
    return {(x.iv, x.b): x.n for x in cut.groupBy("iv", "b").agg(F.sum(n).alias("n")).collect()}


def _within(spans: DataFrame, step: int, wanted: list[int]) -> DataFrame:
    """``spans`` cut to the intervals of ``step`` bits that start at ``wanted``, whose intervals start all at the like places."""
    base = F.col("iv")
    place = F.explode(F.sequence(F.shiftright(F.col("lo") - base, step), F.shiftright(F.col("hi") - base, step)))
    cut = spans.select("lo", "hi", "iv", place.alias("b")).select("lo", "hi", (base + F.shiftleft("b", step)).alias("iv"))
    cut = cut.where(F.col("iv").isin(wanted))
    return cut.select("iv", F.greatest("lo", "iv").alias("lo"), F.least("hi", F.col("iv") + ((1 << step) - 1)).alias("hi"))


def _exact(spans: DataFrame, v: int, most: int) -> list[int]:
    """The quantiles of the cells of ``spans`` (``lo``, ``hi``), by counts in buckets; crowded buckets are parted further."""
    ends = spans.agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum(F.col("hi") - F.col("lo") + 1).alias("n")).first()
    if not ends.n:
        return []
    ranks = _targets(ends.n, v)
    out: list[int | None] = [None] * len(ranks)
    bits = max(1, int(ends.hi - ends.lo).bit_length())
    now = spans.select(F.lit(ends.lo).cast("bigint").alias("iv"), "lo", "hi")
    open_ = {ends.lo: list(enumerate(ranks))}  # wanted ranks, counted within the interval
    while open_:
        step = max(0, bits - (BUCKETS if len(open_) == 1 else FINER).bit_length() + 1)
        counts = _counts(now, bits, step)
        small: dict[int, list[tuple[int, int]]] = {}
        crowded: dict[int, list[tuple[int, int]]] = {}
        for iv, wanted in open_.items():
            found = sorted((b, n) for (i, b), n in counts.items() if i == iv)
            passed = np.cumsum([0, *(n for _, n in found)])
            for i, rank in wanted:
                at = int(np.searchsorted(passed, rank, side="left")) - 1
                start, rest = iv + (found[at][0] << step), int(rank - passed[at])
                if not step:
                    out[i] = start
                else:
                    (crowded if found[at][1] > most else small).setdefault(start, []).append((i, rest))
        if small:
            places = now.sparkSession.createDataFrame([(iv, r, i) for iv, own in small.items() for i, r in own], "iv long, r long, i int")
            cells = _within(now, step, list(small)).select("iv", F.explode(F.sequence("lo", "hi")).alias("z"))
            numbered = cells.withColumn("r", F.row_number().over(Window.partitionBy("iv").orderBy("z")).cast("long"))
            for x in numbered.join(F.broadcast(places), ["iv", "r"]).collect():
                out[x.i] = x.z
        if crowded:
            now = _within(now, step, list(crowded))
        bits, open_ = step, crowded
    return out


def z_quantiles(cells: DataFrame, v: int = V, mode: str = "exact", accuracy: int = 10_000, most: int = SORTED) -> DataFrame:
    """``i`` (0..v) and ``q``; no rows for an empty relation. ``cells`` have ``z``, or ``lo`` and ``hi`` for spans of cells.

    Exact: the cells are counted in buckets (a bounded number of rows reach the driver), and only buckets with a wanted
    rank are looked into. Those of more than ``most`` cells are parted again, down to single cells, so that neither an
    outlier nor a crowded place makes one task sort more than that. ``approx``: within ``1 / accuracy`` of the rank.
    """
    spark = cells.sparkSession
    if mode == "approx":
        if "z" not in cells.columns:
            cells = cells.select(F.explode(F.sequence("lo", "hi")).alias("z"))
        found = cells.agg(F.percentile_approx("z", [i / v for i in range(v + 1)], accuracy).alias("q"))
        return found.select(F.posexplode("q").alias("i", "q"))
    if mode != "exact":
        raise ValueError(f"mode {mode!r}")
    spans = cells.select(F.col("z").alias("lo"), F.col("z").alias("hi")) if "z" in cells.columns else cells.select("lo", "hi")
    kept = spans.persist(StorageLevel.DISK_ONLY)  # read once for each pass, derived once
    try:
        found = _exact(kept, v, most)
    finally:
        kept.unpersist()
    return spark.createDataFrame(list(enumerate(found)), "i int, q long")


def quantile_array(cells: DataFrame, **how) -> list[int]:
    """The vector on the driver: v + 1 numbers."""
    return [x.q for x in z_quantiles(cells, **how).orderBy("i").collect()]


def catalog_quantiles(cells: DataFrame, table: str, v: int = V) -> list[int]:
    """The engine's own column statistics: an equal-height histogram, read back from the catalog. Approximate."""
    spark = cells.sparkSession
    before = {k: spark.conf.get(k) for k in ("spark.sql.statistics.histogram.enabled", "spark.sql.statistics.histogram.numBins")}
    try:
        spark.conf.set("spark.sql.statistics.histogram.enabled", "true")
        spark.conf.set("spark.sql.statistics.histogram.numBins", str(v))
        cells.select("z").write.mode("overwrite").saveAsTable(table)
        spark.sql(f"ANALYZE TABLE {table} COMPUTE STATISTICS FOR COLUMNS z")
        lines = [x.info_value for x in spark.sql(f"DESC EXTENDED {table} z").collect() if str(x.info_name).startswith("bin_")]
    finally:
        for k, x in before.items():
            spark.conf.set(k, x)
        spark.sql(f"DROP TABLE IF EXISTS {table}")
    ends = [tuple(int(float(p.split(":")[1])) for p in x.split(",")[:2]) for x in lines]
    return [ends[0][0], *[hi for _, hi in ends]] if ends else []


def equi_width(cells: DataFrame, v: int = V) -> DataFrame:
    """The histogram baseline: ``b`` (0..v-1) and ``n`` cells in equally wide ranges from the least to the greatest."""
    ends = cells.agg(F.min("z").alias("lo"), F.max("z").alias("hi"))
    placed = cells.crossJoin(F.broadcast(ends)).select(F.least(F.lit(v - 1), F.expr(f"(z - lo) * {v} div (hi - lo + 1)")).cast("int").alias("b"))
    return placed.groupBy("b").agg(F.count("*").alias("n"))


class Distribution:
    """The piecewise linear share of cells up to a number, from quantiles, with jumps where neighbouring ones are equal."""

    def __init__(self, q: list[int], overlap: str = "continuous") -> None:
        if overlap not in ("continuous", "cells"):
            raise ValueError(f"overlap {overlap!r}")
        self.v, self.overlap = len(q) - 1, overlap
        values = np.array(q, np.float64)
        lo, hi = values[:-1], values[1:]
        wide = hi > lo
        self.points = np.unique(values) if len(q) else np.zeros(1)
        self.share = np.zeros(len(self.points))
        for a, b in zip(lo[wide], hi[wide], strict=True):
            self.share += np.clip((self.points - a) / (b - a), 0, 1)
        self.jumps = np.sort(lo[~wide])

    def ends(self, lo: np.ndarray, hi: np.ndarray) -> tuple[tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
        """What ``selectivity`` takes off at the lower end, and what it has reached at the upper: share and jumps."""
        if self.v < 1:
            return (np.zeros(len(lo)),) * 2, (np.zeros(len(hi)),) * 2
        low, high = np.asarray(lo, np.float64), np.asarray(hi, np.float64)
        before = np.interp(low - 1 if self.overlap == "cells" else low, self.points, self.share)
        return (before, np.searchsorted(self.jumps, low, side="left")), (np.interp(high, self.points, self.share), np.searchsorted(self.jumps, high, side="right"))

    def selectivity(self, lo, hi) -> np.ndarray:
        """The mean over the v ranges of the part that [lo, hi] covers; an empty range counts if it lies inside."""
        if self.v < 1:
            return np.zeros(np.shape(lo))
        lo, hi = np.asarray(lo, np.float64), np.asarray(hi, np.float64)
        low = lo - 1 if self.overlap == "cells" else lo
        inner = np.interp(hi, self.points, self.share) - np.interp(low, self.points, self.share)
        jumps = np.searchsorted(self.jumps, hi, side="right") - np.searchsorted(self.jumps, lo, side="left")
        return (inner + jumps) / self.v


def selectivity(lo: Column, hi: Column, q: list[int], overlap: str = "continuous") -> Column:
    """The same estimate as a column, summed range by range."""
    v = len(q) - 1
    if v < 1:
        return F.lit(0.0)
    ranges = F.array(*[F.struct(F.lit(int(a)).cast("bigint").alias("a"), F.lit(int(b)).cast("bigint").alias("b")) for a, b in zip(q, q[1:], strict=False)])
    low = lo - 1 if overlap == "cells" else lo

    def part(x: Column) -> Column:
        covered = F.greatest(F.lit(0).cast("bigint"), F.least(hi, x["b"]) - F.greatest(low, x["a"]))
        inside = F.when((lo <= x["a"]) & (x["a"] <= hi), 1.0).otherwise(0.0)
        return F.when(x["a"] == x["b"], inside).otherwise(covered.cast("double") / (x["b"] - x["a"]).cast("double"))

    return F.aggregate(ranges, F.lit(0.0), lambda s, x: s + part(x)) / v
