"""What the second round mended: hulls of any length, look-up tables, skew, long spans, and the join's plan."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from spanjoin.functions import bitmap
from spanjoin.operators import cost, grouping, metrics, stats
from spanjoin.operators.spans import coalesce
from spanjoin.plans import join, sqlapi, store, tiles


def test_hulls_of_any_length_meet(spark):
    rng = random.Random(5)
    rows = lambda: [(i, a, b) for i in range(150) for a, b in [sorted(rng.randrange(1 << rng.choice([4, 20, 40, 61, 62])) for _ in range(2))]]
    left, right = [(900, 0, (1 << 62) - 1), *rows()], [(901, 1 << 61, (1 << 61) + 5), (902, (1 << 62) - 1, (1 << 62) - 1), *rows()]
    r, s = (spark.createDataFrame(x, "id long, lo long, hi long") for x in (left, right))
    expected = sorted((a, b) for a, x, y in left for b, u, v in right if x <= v and u <= y)
    for strategy in ("tiled", "nested_loop", "broadcast", "range_partition"):
        found = tiles.hull_candidates(r, s, strategy, [0, 1 << 20, 1 << 61])
        assert sorted(tuple(x) for x in found.select("r_id", "s_id").collect()) == expected


def test_curves_agree_in_all_forms(spark):
    import duckdb

    lengths = [1, 2, 1000, 1024, 8191, 8192, 70_000, 1 << 20, 1 << 24, 1 << 26]
    rows = spark.createDataFrame([(x,) for x in lengths], "n long")
    for curve in cost.CURVES.values():
        here = [x[0] for x in rows.select(curve.column(F.col("n"))).collect()]
        there = [duckdb.sql(f"SELECT {curve.sql(str(n))}").fetchall()[0][0] for n in lengths]
        plain = [curve.cost(n) for n in lengths]
        assert here == pytest.approx(plain, rel=1e-12) and there == pytest.approx(plain, rel=1e-12)
        assert plain == sorted(plain) and all(abs(sum(curve.parts(n)) - y) < 1e-9 for n, y in zip(lengths, plain, strict=True))
    assert cost.curves_of(cost.curve_table(spark)) == cost.CURVES
    assert len({c.points for c in cost.CURVES.values()}) == len(cost.CURVES)


def test_packers_give_different_covers():
    rng, lo, at = random.Random(5), [], 0
    for _ in range(600):
        at += rng.choice([2, 5, 60, 4000, 90_000, 2_000_000])
        lo.append(at)
    q = list(range(0, at, at // 100))[:101]
    cuts = {p: grouping.cost_cuts(lo, lo, cost.CostModel.of(q, p, 0.1)) for p in cost.CURVES}
    assert cuts["bz2"] != cuts["gaplz"] and cuts["raw"] != cuts["gaplz"]
    assert len(cuts["gaplz"]) < len(cuts["bz2"])


def test_measured_curves_can_be_used(spark):
    rng = random.Random(3)
    cells = spark.createDataFrame([(c, i, z) for c in (0, 1) for i in range(12) for z in {rng.randrange(4000) for _ in range(40)}], "cls int, id long, z long")
    heads = grouping.gap_group(coalesce(cells), 200, nested=True)
    curves = metrics.calibrated(heads, ["raw", "gaplz"])
    assert set(curves) == {"raw", "gaplz"} and all(c.cost(100) > 0 for c in curves.values())
    r, s = (cells.where(F.col("cls") == c).select("id", "z") for c in (0, 1))
    got = {tuple(x) for x in join.intersect_join(r, s, curve=curves["gaplz"], c_f=0.01).collect()}
    assert got == {tuple(x) for x in join.cell_join(r, s).collect()}


@pytest.mark.parametrize("most", [1 << 18, 5])
def test_quantiles_of_crowded_places(spark, most):
    """An outlier at the far end, and most cells on one number or close together."""
    rng = random.Random(2)
    for values in ([5] * 300 + [1 << 61] + list(range(100, 160)), [(1 << 40) + rng.randrange(50) for _ in range(200)] + [0], [7], list(range(1000, 0, -1))):
        s, n = sorted(values), len(values)
        expected = [s[0], *(s[-(-i * n // 10) - 1] for i in range(1, 11))]
        cells = spark.createDataFrame([(x,) for x in values], "z long")
        assert [x.q for x in stats.z_quantiles(cells, 10, most=most).orderBy("i").collect()] == expected
    wide = spark.createDataFrame([(0, 99), (50, 149), (1 << 50, (1 << 50) + 9)], "lo long, hi long")
    flat = sorted([*range(100), *range(50, 150), *range(1 << 50, (1 << 50) + 10)])
    assert [x.q for x in stats.z_quantiles(wide, 7, most=most).orderBy("i").collect()] == [flat[0], *(flat[-(-i * 210 // 7) - 1] for i in range(1, 8))]


@settings(max_examples=60)
@given(st.lists(st.tuples(st.integers(0, 30), st.integers(1, 90)), min_size=1, max_size=12), st.integers(1, 4))
def test_long_spans_are_cut_at_whole_blocks(steps, most):
    lo, hi, at = [], [], 0
    for gap, n in steps:
        lo.append(at + gap)
        hi.append(at + gap + n - 1)
        at += gap + n + 1
    a, b = grouping.shortened(np.array(lo), np.array(hi), most)
    assert {z for x, y in zip(a, b, strict=True) for z in range(x, y + 1)} == {z for x, y in zip(lo, hi, strict=True) for z in range(x, y + 1)}
    assert ((b >> 3) - (a >> 3) < most).all()


@pytest.mark.parametrize("grouper", ["hull", "gap", "black", "cost", "error", "size"])
def test_no_container_passes_its_bound(spark, grouper):
    spans = spark.createDataFrame([(0, 1, 0, 5000), (0, 1, 5010, 5012), (0, 2, 3, 3), (0, 2, 90_000, 90_001)], "cls int, id long, lo long, hi long")
    heads = join.group(spans, join.Config(grouper=grouper, max_gap=None, max_container_bytes=64, k=2), [0, 100, 90_000])
    assert heads.where((F.shiftright("hi", 3) - F.shiftright("lo", 3)) >= 64).count() == 0
    assert heads.groupBy("id").agg(F.sum("n_black").alias("n")).orderBy("id").collect() == [(1, 5004), (2, 3)]
    assert heads.groupBy("id", "seq").count().where("count > 1").count() == 0


def test_a_span_of_billions_of_cells(spark):
    spans = spark.createDataFrame([(0, 1, 5, (1 << 31) + 4)], "cls int, id long, lo long, hi long")
    heads = join.group(spans, join.Config(grouper="black"), [])
    assert heads.agg(F.sum("n_black")).first()[0] == 1 << 31 and heads.agg(F.max(F.col("hi") - F.col("lo"))).first()[0] < 8 * (16 << 20)


def test_a_run_is_not_spelled_out():
    import tracemalloc

    tracemalloc.start()
    blob = bitmap.encode(np.array([3]), np.array([(1 << 27) + 2]))
    assert len(blob) == (1 << 24) + 1 and tracemalloc.get_traced_memory()[1] < 3 * len(blob)
    tracemalloc.stop()
    assert bitmap.holds(3, blob, np.array([0, 1 << 20]), np.array([2, 1 << 21])).tolist() == [False, True]


def test_one_huge_object(spark):
    """Ten million cells of one object, their runs formed by blocks of the curve."""
    cells = spark.range(10_000_000).select(F.lit(1).cast("bigint").alias("id"), (F.col("id") * 3 - F.col("id") % 2).alias("z"))
    other = spark.createDataFrame([(7, 2), (8, 29_999_997), (9, 5)], "id long, z long")
    found = join.intersect_join(cells, other, grouper="gap", max_gap=0, block_bits=18, checked=True, certainty=True)
    assert {tuple(x) for x in found.collect()} == {(1, b) for b, z in ((7, 2), (8, 29_999_997), (9, 5)) if any(3 * i - i % 2 == z for i in (z // 3, z // 3 + 1))}


def test_both_sides_are_grouped_once_and_tables_go(spark, monkeypatch):
    calls = []
    plain = join.group
    monkeypatch.setattr(join, "group", lambda *a: calls.append(1) or plain(*a))
    r, s = (spark.createDataFrame([(i, z) for i in range(30) for z in range(i * 3, i * 3 + 9, k)], "id long, z long") for k in (2, 3))
    run = join.plan_join(r, s)
    assert len(calls) == 2
    for part in (run.candidates, run.hits, run.decided, run.open, run.outer):
        plan = part._jdf.queryExecution().executedPlan().toString()
        assert "Window" not in plan and "MapInArrow" not in plan  # read from tables
    before = set(store._made)
    run.close()
    assert before - set(store._made) >= set(run.used)


def test_waves_open_the_densest_first(spark, monkeypatch):
    """Pairs whose only hit is their least dense candidate are found in the last wave."""
    rows = [(1, 1000 * i + d) for i in range(40) for d in (0, 2 + i % 3)]
    other = [(2, 1000 * i + d) for i in range(40) for d in ((1, 5) if i < 39 else (0, 900))]
    r, s = (spark.createDataFrame(x, "id long, z long") for x in (rows, other))
    monkeypatch.setattr(join, "SMALL", 0)
    run = join.plan_join(r, s, join.Config(grouper="gap", max_gap=950, certainty=False))
    assert [tuple(x) for x in run.pairs.collect()] == [(1, 2)] and run.waves >= 3


def test_two_sql_joins_side_by_side(spark):
    make = lambda *x: spark.createDataFrame([(i, z) for i, own in enumerate(x) for z in own], "id long, z long")
    one, two = sqlapi.sql_join(make([1, 2, 9], [30]), make([9], [31])), sqlapi.sql_join(make([5]), make([5], [6], [5, 7]))
    assert sorted(map(tuple, one.collect())) == [(0, 0)] and sorted(map(tuple, two.collect())) == [(0, 0), (0, 2)]
    assert not [x.name for x in spark.catalog.listTables() if x.isTemporary and x.name.startswith(("prepared_", "spans_"))]
