"""Measures over data sets, covers and joins. Timed ones are rows to look at, never asserted."""

from __future__ import annotations

import time
from collections.abc import Iterator, Sequence
from dataclasses import replace

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import bitmap, packers
from . import certainty, grouping, stats
from .cost import C_F, CURVES, PAGE, Curve, calibrate, calibrate_cf, n_bytes
from .refine import bitmaps
from .spans import KEYS, with_gap

#: Gap limits of the sweep, on a logarithmic scale; the last stands for no limit.
LIMITS = (0, 4, 32, 256, 2048, 16384, 131072, 1 << 40)


def dataset(cells: DataFrame, bits: int, dims: int) -> DataFrame:
    return cells.groupBy("cls").agg(F.count("*").alias("n_cells"), F.countDistinct("id").alias("n_objects"), F.lit(1 << bits * dims).cast("bigint").alias("space"))


def _classes(df: DataFrame, length) -> DataFrame:
    return df.groupBy((F.length(F.bin(length)) - 1).cast("int").alias("log2")).agg(F.count("*").alias("n"))


def length_hist(spans: DataFrame) -> DataFrame:
    return _classes(spans, F.col("hi") - F.col("lo") + 1)


def gap_hist(spans: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    return _classes(with_gap(spans, keys).where("before is not null"), F.col("before"))


def containers(cells: DataFrame, heads: DataFrame) -> DataFrame:
    """Cells, containers and objects of each class, and the white area that the cover adds."""
    found = heads.groupBy("cls").agg(F.count("*").alias("containers"), F.countDistinct("id").alias("objects"), F.sum("n_white").alias("white"), F.avg("density").alias("avg_density"))
    return cells.groupBy("cls").agg(F.count("*").alias("n_cells")).join(found, "cls")


def storage(heads: DataFrame, names: Sequence[str]) -> DataFrame:
    """Packed and raw bytes and pages of all bitmaps, by packer."""
    out = None
    for name in names:
        body = bitmaps(heads, ["cls", "id", "seq"], name)
        one = body.agg(F.lit(name).alias("packer"), F.sum(F.octet_length("blob")).cast("bigint").alias("bytes"), F.sum("raw_len").alias("raw_bytes"), F.sum(F.ceil(F.octet_length("blob") / PAGE)).cast("bigint").alias("pages"))
        out = one if out is None else out.unionByName(one)
    return out


def ratio(stored: DataFrame) -> DataFrame:
    return stored.withColumn("ratio", F.col("raw_bytes") / F.col("bytes"))


def packer_time(heads: DataFrame, names: Sequence[str]) -> DataFrame:
    """Seconds to pack and unpack all bitmaps, summed over the workers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        spent = {n: [0.0, 0.0] for n in names}
        for batch in batches:
            for spans in batch.column("spans"):
                raw = bitmap.encode(spans.values.field("lo").to_numpy(), spans.values.field("hi").to_numpy())
                for n in names:
                    t0 = time.perf_counter()
                    blob = packers.pack(n, raw)
                    t1 = time.perf_counter()
                    packers.unpack(n, blob, len(raw))
                    spent[n][0] += t1 - t0
                    spent[n][1] += time.perf_counter() - t1
        yield pa.RecordBatch.from_arrays([pa.array(list(spent)), pa.array([x[0] for x in spent.values()]), pa.array([x[1] for x in spent.values()])], ["packer", "pack_s", "unpack_s"])

    return heads.select("spans").mapInArrow(run, "packer string, pack_s double, unpack_s double").groupBy("packer").agg(F.sum("pack_s").alias("pack_s"), F.sum("unpack_s").alias("unpack_s"))


def est_cost(heads: DataFrame, q: dict[int, list[int]], curve: Curve, c_f: float = C_F) -> DataFrame:
    """Modelled cost of each object's cover for each container of the partner."""
    lo, hi = F.col("lo"), F.col("hi")
    sigma = F.when(F.col("cls") == 0, stats.selectivity(lo, hi, q[0])).otherwise(stats.selectivity(lo, hi, q[1]))
    return heads.groupBy("cls", "id").agg(F.round(F.sum(c_f + sigma * curve.column(n_bytes(lo, hi))), 6).alias("est_cost"))


def selectivity_error(cells: DataFrame, heads: DataFrame, v: int = stats.V) -> DataFrame:
    """Estimated and observed share of S's containers that each container of R meets."""
    from ..plans.tiles import hull_candidates

    q = stats.quantile_array(cells.where("cls = 1"), v=v)
    r, s = (heads.where(F.col("cls") == c).drop("cls") for c in (0, 1))
    met = hull_candidates(r.select("id", "seq", "lo", "hi"), s.select("id", "seq", "lo", "hi")).groupBy(F.col("r_id").alias("id"), F.col("r_seq").alias("seq")).agg(F.count("*").alias("met"))
    n = s.agg(F.count("*").alias("n"))
    found = r.join(met, ["id", "seq"], "left").crossJoin(F.broadcast(n))
    return found.select("id", "seq", F.round(stats.selectivity(F.col("lo"), F.col("hi"), q), 9).alias("estimated"), F.round(F.coalesce("met", F.lit(0)) / F.col("n"), 9).alias("observed"))


def selectivity_by_v(cells: DataFrame, heads: DataFrame, resolutions: Sequence[int] = (10, 100, 1000)) -> DataFrame:
    out = None
    for v in resolutions:
        one = selectivity_error(cells, heads, v).agg(F.lit(v).alias("v"), F.round(F.avg(F.abs(F.col("estimated") - F.col("observed"))), 9).alias("mean_error"))
        out = one if out is None else out.unionByName(one)
    return out


def funnel(candidates: DataFrame) -> DataFrame:
    """Hull candidates, object pairs, pairs decided from heads, and how often each test fires."""
    r, s = certainty.head("r_"), certainty.head("s_")
    pair = F.struct("r_id", "s_id")
    fired = [F.count_if(test(r, s)).cast("bigint").alias(name) for name, test in certainty.TESTS.items()]
    return candidates.agg(F.count("*").alias("candidates"), F.countDistinct(pair).alias("pairs"), F.countDistinct(F.when(certainty.decide(r, s), pair)).alias("decided_pairs"), *fired)


def pages(covers) -> DataFrame:
    """Pages that the bodies of undecided candidates take, each body once; ``covers`` as ``join.covered`` makes them. No candidate is a row."""
    from ..plans import sliced
    from ..plans.store import HEAD

    asked = sliced.undecided(covers.outer.select(*HEAD), covers.inner.head.select(*HEAD))
    body = covers.inner.body.select("id", "seq", F.octet_length("blob").alias("n"))
    return body.join(asked, ["id", "seq"], "left_semi").agg(F.count("*").alias("bodies"), F.sum(F.ceil(F.col("n") / PAGE)).cast("bigint").alias("pages"))


class PhaseTimer:
    """Wall clock of each phase; a phase ends when its table is written."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    def run(self, phase: str, make):
        start = time.perf_counter()
        made = make()
        self.seconds[phase] = self.seconds.get(phase, 0.0) + time.perf_counter() - start
        return made


def timed_join(r: DataFrame, s: DataFrame, config) -> tuple[dict[str, float], dict[str, int]]:
    """Seconds of preparation, grouping on the fly, filter (it counts what meets, by slices of the curve) and refinement, over cells or spans; numbers of pairs, stored containers and bytes, and candidates."""
    from ..plans import join, sliced
    from ..plans.store import discard, written

    timer, used = PhaseTimer(), []

    def kept(df: DataFrame, label: str) -> DataFrame:
        found, path = written(df, label)
        used.append(path)
        return found

    spans_r, spans_s = timer.run("spans", lambda: kept(join.spans_of(r, config, True), "outer-spans")), timer.run("spans", lambda: kept(join.spans_of(s, config, True), "inner-spans"))
    q_r = stats.quantile_array(spans_r, v=config.v)
    inner = timer.run("preparation", lambda: join.prepare_spans(spans_s, q_r, config))
    outer = timer.run("grouping", lambda: kept(join.group(spans_r, config, inner.q).drop("cls"), "outer"))
    candidates = timer.run("filter", lambda: sliced.count_candidates(outer, inner.head))
    listed = timer.run("refinement", lambda: kept(sliced.partners(outer, inner.head, inner.body, config.certainty, config.order_by_density), "pairs"))
    timer.seconds["total"] = sum(timer.seconds.values())
    stored = inner.body.agg(F.count("*").alias("containers"), F.coalesce(F.sum(F.octet_length("blob")), F.lit(0)).alias("bytes")).first()
    pairs = listed.agg(F.coalesce(F.sum(F.size("r_ids")), F.lit(0))).first()[0]
    facts = {"pairs": pairs, "containers": stored.containers, "bytes": stored.bytes, "candidates": candidates}
    discard(*used, inner.path)
    return timer.seconds, facts


def phases(r: DataFrame, s: DataFrame, config) -> DataFrame:
    seconds, facts = timed_join(r, s, config)
    return r.sparkSession.createDataFrame([(k, v, facts["pairs"]) for k, v in seconds.items()], "phase string, seconds double, pairs long")


def speedup(r: DataFrame, s: DataFrame) -> DataFrame:
    """The cost-based grouper with the gap packer against one raw container for each object."""
    from ..plans.join import Config

    ours, n = timed_join(r, s, Config())
    plain, m = timed_join(r, s, Config(grouper="hull", packer="raw", certainty=False, max_container_bytes=None))
    return r.sparkSession.createDataFrame([(ours["total"], plain["total"], plain["total"] / ours["total"], n["pairs"] == m["pairs"])], "ours_s double, plain_s double, speedup double, same_pairs boolean")


def sweep_gap(spans: DataFrame, limits: Sequence[int]) -> DataFrame:
    """Containers and raw bytes for each limit."""
    out = None
    for x in limits:
        one = grouping.gap_group(spans, x).agg(F.lit(x).cast("bigint").alias("max_gap"), F.count("*").alias("containers"), F.sum(n_bytes(F.col("lo"), F.col("hi"))).alias("raw_bytes"))
        out = one if out is None else out.unionByName(one)
    return out


def sweep_candidates(spans: DataFrame, limits: Sequence[int]) -> DataFrame:
    """Hull candidates and the object pairs among them for each limit."""
    from ..plans.tiles import hull_candidates

    out = None
    for x in limits:
        heads = grouping.gap_group(spans, x)
        r, s = (heads.where(F.col("cls") == c).select("id", "seq", "lo", "hi") for c in (0, 1))
        one = hull_candidates(r, s).agg(F.lit(x).cast("bigint").alias("max_gap"), F.count("*").alias("candidates"), F.countDistinct("r_id", "s_id").alias("pairs"))
        out = one if out is None else out.unionByName(one)
    return out


def regret(r: DataFrame, s: DataFrame, packer: str, limits: Sequence[int | None]) -> DataFrame:
    """Join seconds for each gap limit and for the cost-based grouper, and their ratio to the best limit."""
    from ..plans.join import Config

    base, rows = Config(packer=packer), []
    for x in limits:
        rows.append(("gap" if x is not None else "hull", x, timed_join(r, s, replace(base, grouper="gap", max_gap=x))[0]["total"]))
    best = min(x[2] for x in rows)
    rows.append(("cost", None, timed_join(r, s, base)[0]["total"]))
    return r.sparkSession.createDataFrame([(*x, x[2] / best) for x in rows], "grouper string, max_gap long, seconds double, to_best double")


def calibrated(heads: DataFrame, names: Sequence[str] = tuple(packers.PACKERS), each: int = 48) -> dict[str, Curve]:
    """Look-up tables measured on this machine, over ``each`` bitmaps of every octave of length; feed them to ``Config.curve``."""
    octave = F.length(F.bin(n_bytes(F.col("lo"), F.col("hi"))))
    ranked = heads.withColumn("n", F.row_number().over(Window.partitionBy(octave).orderBy(F.xxhash64("id", "seq"))))
    raw = [bytes(x.blob) for x in bitmaps(ranked.where(F.col("n") <= each), ["id", "seq"]).select("blob").collect()]
    return {name: Curve.fitted(name, calibrate(name, raw)) for name in names} if raw else {}


def calibration(heads: DataFrame) -> DataFrame:
    """The measured look-up tables as rows, next to the fixed ones' cost at the same lengths."""
    rows = [(p, *x, float(CURVES[p].cost(x[0]))) for p, c in calibrated(heads).items() for x in c.points]
    return heads.sparkSession.createDataFrame(rows, "packer string, n_bytes long, cost_io double, cost_cpu double, fixed_cost double")


def calibration_cf(heads: DataFrame) -> DataFrame:
    """Seconds of one hull test in a nested loop over the heads, by blocks: each test of two heads that it makes counts."""
    from ..plans.store import discard, written
    from ..plans.tiles import block_pairs, blocks, tested

    made = [written(blocks(heads.where(F.col("cls") == c).select("lo", "hi")), "blocks") for c in (0, 1)]

    def loop(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tests = hits = 0
        for batch in batches:
            for k in range(batch.num_rows):
                a, b = (batch.column(c)[k].values for c in ("r_rows", "s_rows"))
                tests += len(a) * len(b)
                hits += len(tested(a, b)[0])
        yield pa.RecordBatch.from_pydict({"tests": pa.array([tests], pa.int64()), "hits": pa.array([hits], pa.int64())})

    tests = 0

    def run() -> int:
        nonlocal tests
        tests = block_pairs(*(x for x, _ in made), blocked=True).mapInArrow(loop, "tests long, hits long").agg(F.coalesce(F.sum("tests"), F.lit(0))).first()[0]
        return tests

    each = calibrate_cf(run)
    discard(*(path for _, path in made))
    return heads.sparkSession.createDataFrame([(tests, each)], "tests long, seconds_each double")
