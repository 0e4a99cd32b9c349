"""Worked examples, operator identities, groupers and packers."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from spanjoin.functions import bitmap, curve, packers
from spanjoin.operators import certainty, grouping, refine, stats
from spanjoin.operators.cost import CURVES, CostModel
from spanjoin.plans import join, tiles


def runs(cells):
    out = []
    for z in sorted(cells):
        if out and out[-1][1] + 1 == z:
            out[-1][1] = z
        else:
            out.append([z, z])
    return [tuple(x) for x in out]


CELLS = st.sets(st.integers(0, 200), min_size=1, max_size=60)


@pytest.mark.parametrize(
    ("spans", "hexed", "density", "gap"),
    [([(2, 3)], "30", 1.0, 0), ([(18, 19), (22, 23), (25, 25)], "3340", 5 / 8, 2), ([(32, 33), (37, 37)], "c4", 3 / 6, 3), ([(7, 8)], "0180", 1.0, 0)],
)
def test_worked_containers(spark, spans, hexed, density, gap):
    lo, hi = np.array(spans).T
    blob = bitmap.encode(lo, hi)
    assert blob.hex() == hexed
    back = bitmap.decode(int(lo[0]), blob)
    assert (back[0] == lo).all() and (back[1] == hi).all()
    row = grouping.hull_group(spark.createDataFrame([(0, 1, a, b) for a, b in spans], "cls int, id long, lo long, hi long")).first()
    assert (row.density, row.gap) == (density, gap)
    assert row.n_black + row.n_white == row.hi - row.lo + 1


@given(CELLS)
def test_bitmap_round_trip(cells):
    lo, hi = np.array(runs(cells)).T
    blob = bitmap.encode(lo, hi)
    assert len(blob) == bitmap.raw_length(int(lo[0]), int(hi[-1]))
    assert [tuple(x) for x in zip(*(y.tolist() for y in bitmap.decode(int(lo[0]), blob)), strict=True)] == runs(cells)


@given(st.binary(max_size=300) | st.lists(st.sampled_from([b"\0" * 9, b"ab\0c", b"\xff" * 5, b"x"]), max_size=40).map(b"".join))
def test_packers_are_lossless(raw):
    for name in packers.PACKERS:
        assert packers.unpack(name, packers.pack(name, raw), len(raw)) == raw


def test_gap_packer_shrinks_gaps_and_patterns():
    assert len(packers.pack("gaplz", bytes(100_000))) < 8
    assert len(packers.pack("gaplz", b"\x11\x22\x33" * 10_000)) < 20


@given(st.integers(1, 3), st.data())
def test_box_spans_equal_cells(dims, data):
    bits = 4
    lows = [data.draw(st.integers(0, 12)) for _ in range(dims)]
    sizes = [data.draw(st.integers(1, 4)) for _ in range(dims)]

    def z(point):
        return sum((p >> b & 1) << dims * b + i for i, p in enumerate(point) for b in range(bits)) if dims > 1 else point[0]

    points = [()]
    for low, size in zip(lows, sizes, strict=True):
        points = [(*p, x) for p in points for x in range(low, low + size)]
    assert curve.dyadic_spans(lows, sizes, bits) == runs({z(p) for p in points})


def test_quantiles_by_whole_numbers(spark):
    cells = spark.range(1, 101).selectExpr("id as z")
    assert stats.quantile_array(cells) == [1, *range(1, 101)]
    for values, v in (([5], 3), ([1, 1, 2, 9], 10), (list(range(50, 0, -1)) * 2, 7)):
        got = stats.quantile_array(spark.createDataFrame([(x,) for x in values], "z long"), v=v)
        s, n = sorted(values), len(values)
        assert got == [s[0], *(s[-(-i * n // v) - 1] for i in range(1, v + 1))]
    assert stats.quantile_array(spark.createDataFrame([], "z long")) == []


def test_selectivity_by_hand(spark):
    assert stats.Distribution([0, 10, 20]).selectivity(5, 15) == 0.5
    assert stats.Distribution([7, 7, 7]).selectivity(7, 7) == 1
    assert stats.Distribution([7, 7, 7]).selectivity(8, 9) == 0
    row = spark.sql("select 5L lo, 15L hi").select(stats.selectivity(*map(stats.F.col, ("lo", "hi")), [0, 10, 20]).alias("s")).first()
    assert row.s == 0.5


def naive_cuts(lo, hi, model, s, e):
    if s == e:
        return []
    g = max(range(s, e), key=lambda i: (lo[i + 1] - hi[i], -i))
    if model.price(lo[s], hi[g]) + model.price(lo[g + 1], hi[e]) < model.price(lo[s], hi[e]):
        return sorted([g, *naive_cuts(lo, hi, model, s, g), *naive_cuts(lo, hi, model, g + 1, e)])
    return []


@settings(max_examples=50)
@given(CELLS, CELLS, st.sampled_from(["raw", "gaplz"]), st.sampled_from([0.0001, 0.01, 0.1]))
def test_cost_grouper_equals_plain_recursion(cells, partner, packer, c_f):
    lo, hi = (list(x) for x in zip(*runs(cells), strict=True))
    s = sorted(partner)
    model = CostModel.of([s[0], *(s[-(-i * len(s) // 10) - 1] for i in range(1, 11))], packer, c_f)
    cuts = grouping.cost_cuts(lo, hi, model)
    assert cuts == naive_cuts(lo, hi, model, 0, len(lo) - 1)


def test_flat_curve_cuts_less():
    rng = random.Random(5)
    lo, at = [], 0
    for _ in range(400):
        at += rng.choice([2, 5, 60, 4000, 90000])
        lo.append(at)
    q = list(range(0, at, at // 100))[:101]
    n = {p: len(grouping.cost_cuts(lo, lo, CostModel.of(q, p))) for p in ("raw", "gaplz")}
    assert n["gaplz"] <= n["raw"] and CURVES["gaplz"].cost(10_000) < CURVES["raw"].cost(10_000)


@given(CELLS, st.floats(0, 1))
def test_error_bound(cells, eps):
    lo, hi = (list(x) for x in zip(*runs(cells), strict=True))
    cuts = grouping.error_cuts(lo, hi, eps)
    ends = list(zip([0, *(c + 1 for c in cuts)], [*cuts, len(lo) - 1], strict=True))
    length = sum(hi[b] - lo[a] + 1 for a, b in ends)
    assert length - len(cells) <= eps * length + 1e-9


def test_certainty_is_sound_and_every_test_fires(spark):
    rng = random.Random(11)
    rows = []
    for n in range(3000):
        a, b = ({rng.randrange(30) for _ in range(rng.choice([1, 2, 3, 8, 20]))} for _ in range(2))
        if rng.random() < 0.4:
            start, size = rng.randrange(25), rng.randrange(1, 6)
            a = set(range(start, start + size))

        def head(cells):
            s = runs(cells)
            return [s[0][0], s[-1][1], s[-1][1] - s[0][0] + 1 - len(cells), max([y[0] - x[1] - 1 for x, y in zip(s, s[1:], strict=False)], default=0)]

        rows.append([n, bool(a & b), *head(a), *head(b)])
    df = spark.createDataFrame(rows, "n int, hit boolean, r_lo long, r_hi long, r_n_white long, r_gap long, s_lo long, s_hi long, s_n_white long, s_gap long")
    r, s = certainty.head("r_"), certainty.head("s_")
    met = df.where(certainty.hulls_overlap(r, s))
    for test in certainty.TESTS.values():
        fired = met.where(test(r, s))
        assert fired.where("not hit").count() == 0 and fired.count() > 0
    assert df.where(certainty.decide(r, s) & ~stats.F.col("hit")).count() == 0
    assert df.where(certainty.reason(r, s).isNotNull()).count() == df.where(certainty.decide(r, s)).count()


def objects(rng, n, wide=400):
    return {i: {rng.randrange(wide) + k for _ in range(rng.randrange(1, 6)) for k in range(rng.randrange(1, 4))} for i in range(n)}


def relation(spark, found):
    return spark.createDataFrame([(i, z) for i, cells in found.items() for z in cells], "id long, z long")


@pytest.mark.parametrize(
    "how",
    [{}, {"grouper": "gap", "max_gap": 3, "packer": "bz2"}, {"grouper": "hull", "certainty": False, "packer": "raw"}, {"grouper": "black", "order_by_density": False}, {"grouper": "error", "strategy": "nested_loop"}, {"grouper": "size", "k": 2, "refine_on": "spans"}, {"strategy": "range_partition"}, {"grouper": "hull", "hull": False, "refine_on": "spans", "strategy": "broadcast"}],
)
def test_joins_equal_brute_force(spark, how):
    rng = random.Random(3)
    r, s = objects(rng, 25), objects(rng, 20)
    expected = {(a, b) for a in r for b in s if r[a] & s[b]}
    got = [tuple(x) for x in join.intersect_join(relation(spark, r), relation(spark, s), **how).collect()]
    assert len(got) == len(set(got)) and set(got) == expected


def test_join_edge_cases(spark):
    def pairs(r, s):
        return {tuple(x) for x in join.intersect_join(spark.createDataFrame(r, "id long, z long"), spark.createDataFrame(s, "id long, z long")).collect()}

    assert pairs([(1, z) for z in range(4)], [(2, z) for z in range(4, 8)]) == set()
    assert pairs([(1, 0), (1, 9)], [(2, 4), (2, 5)]) == set()
    assert pairs([(1, (1 << 62) - 1)], [(2, (1 << 62) - 1)]) == {(1, 2)}
    assert pairs([], [(2, 4)]) == set() and pairs([(2, 4)], []) == set()
    assert pairs([(1, 5), (1, 5)], [(1, 5)]) == {(1, 1)}
    for bad in ([(None, 1)], [(1, None)], [(1, -1)]):
        with pytest.raises(ValueError, match="null"):
            pairs(bad, [(1, 1)])


def test_tiles_lose_and_double_nothing(spark):
    rng = random.Random(8)
    make = lambda n: spark.createDataFrame([(i, lo, lo + rng.choice([0, 3, 15, 16, 200, 70_000])) for i in range(n) for lo in [rng.randrange(100_000)]], "id long, lo long, hi long")
    r, s = make(300), make(300)
    plain = sorted(tuple(x) for x in tiles.hull_candidates(r, s, "nested_loop").select("r_id", "s_id").collect())
    for strategy in ("tiled", "broadcast", "range_partition"):
        assert sorted(tuple(x) for x in tiles.hull_candidates(r, s, strategy, [0, 500, 40_000]).select("r_id", "s_id").collect()) == plain


def test_tiled_plan_is_an_equi_join(spark):
    heads = spark.range(10).selectExpr("id", "id * 3 as lo", "id * 3 + 1 as hi")
    plan = tiles.hull_candidates(heads, heads)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan


@given(CELLS, CELLS)
def test_refinements_agree(a, b):
    x, y = runs(a), runs(b)
    cover = lambda s: [(s[0][0], s[-1][1], bitmap.encode(*np.array(s).T))]
    lo, hi = np.array(y).T
    assert bitmap.holds_any(x[0][0], cover(x)[0][2], lo, hi) == bool(a & b)
    assert refine.spans_intersect(x, y) == refine.covers_intersect(cover(x), cover(y)) == bool(a & b)


def test_blobs_stay_out_of_head_scans(spark, tmp_path):
    from spanjoin.plans import store

    heads = grouping.gap_group(spark.createDataFrame([(0, i, z, z) for i in range(5) for z in range(0, 50, 7)], "cls int, id long, lo long, hi long"), 3, nested=True)
    store.write_nested(store.nested(heads, refine.bitmaps(heads, ["id", "seq"])), f"file://{tmp_path}/n")
    found = store.read_nested(spark, f"file://{tmp_path}/n", ["seq", "lo", "hi"])
    schema = found._jdf.queryExecution().executedPlan().toString().partition("ReadSchema")[2].splitlines()[0]
    assert "blob" not in schema and found.count() == 40
