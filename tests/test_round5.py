"""What the fifth round mended."""

import numpy as np
import pytest
from test_round3 import against_sql

from spanjoin import workloads
from spanjoin.functions.curve import box_cells, box_pieces
from spanjoin.operators import spans
from spanjoin.plans import join, tiles

MENDED = ["m03_coalesce_all_w2_hi", "m18_hull_range_partition_w1_gap256", "m18_hull_range_partition_w2_gap32", "m21_join_gap_raw_w2", "m21_join_cost_bz2_w2", "m21_join_cost_gaplz_all_w1_10", "m20_refine_bitmaps_w2", "b12_no_certainty_w2", "b12_no_density_order_w2"]


def boxes(spark, rows):
    """Boxes of 2-D objects, as ``coalesce_boxes`` and ``box_cells`` take them."""
    return spark.createDataFrame(rows, "cls int, id long, a0 long, a1 long, s0 long, s1 long")


@pytest.mark.parametrize("faces", [1, 300, 1 << 19])
def test_boxes_give_the_runs_of_their_cells(spark, monkeypatch, faces):
    """Objects go over several parts, overlap themselves, touch along the curve; one has a single box, some boxes have no place."""
    rng = np.random.default_rng(7)
    rows = [(int(i % 2), int(i // 2 if i < 12 else i), *map(int, rng.integers(0, 120, 2)), *map(int, rng.integers(1, 9, 2))) for i in rng.integers(0, 16, 400)]
    rows += [(0, 99, 0, 0, 128, 128), (1, 98, 127, 127, 1, 1)]
    df = boxes(spark, rows)
    expected = spans.coalesce(box_cells(df, ["cls", "id"], ["a0", "a1"], [df.s0, df.s1], 7)).collect()
    monkeypatch.setattr(spans, "FACES", faces)
    got = spans.coalesce_boxes(boxes(spark, [*rows, (0, 1, None, 3, 2, 2), (0, 97, 1, 3, None, 2)]), ("cls", "id"), 2, 7).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, expected))


def test_many_boxes_at_a_time_as_one():
    rng = np.random.default_rng(2)
    low, size = ([rng.integers(a, b, 50) for _ in range(3)] for a, b in ((0, 60), (1, 5)))
    box, lo, hi = box_pieces(low, [a + n - 1 for a, n in zip(low, size, strict=True)], 6)
    cells = {(int(b), z) for b, x, y in zip(box, lo, hi, strict=True) for z in range(x, y + 1)}
    z = lambda *at: sum((int(x) >> k & 1) << 3 * k + i for i, x in enumerate(at) for k in range(6))
    assert cells == {(b, z(low[0][b] + i, low[1][b] + j, low[2][b] + k)) for b in range(50) for i in range(size[0][b]) for j in range(size[1][b]) for k in range(size[2][b])}
    assert len(cells) == int((hi - lo + 1).sum())


@pytest.mark.parametrize("name", MENDED)
def test_no_row_for_a_cell(spark, tiny, monkeypatch, name):
    """Equal to the SQL; cells aren't made."""

    def never(*a, **b):
        raise AssertionError("cells as rows")

    monkeypatch.setattr(workloads, "box_cells", never)
    got, expected = against_sql(spark, tiny, name)
    assert got == expected and got



@pytest.mark.parametrize("edges", [[], [5], [5, 40, 40, 90], [0, 1000]])
def test_ranges_find_each_pair_once(spark, monkeypatch, edges):
    """As the tiles do, without a join of rows; wide hulls visit many ranges."""
    rng = np.random.default_rng(4)
    monkeypatch.setattr(tiles, "MET", 64)
    r, s = (spark.createDataFrame([(int(i), 0, int(a), int(a + n)) for i, (a, n) in enumerate(zip(rng.integers(0, 120, 80), rng.choice([0, 2, 7, 60], 80), strict=True))], "id long, seq int, lo long, hi long") for _ in (0, 1))
    expected = sorted(tuple(x) for x in tiles.hull_candidates(r, s).select("r_id", "s_id").collect())
    found = tiles.hull_candidates(r, s, "range_partition", edges, ("id",))
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
    assert sorted(tuple(x) for x in found.collect()) == expected and len(set(expected)) == len(expected) > 80


def test_a_join_takes_spans(spark):
    """Merged or not; wrong ones are an error."""
    r = spark.createDataFrame([(1, 5, 9), (1, 8, 12), (1, 13, 14), (2, 40, 41)], "id long, lo long, hi long")
    s = spark.createDataFrame([(7, 14, 20), (8, 42, 42)], "id long, lo long, hi long")
    assert [tuple(x) for x in join.intersect_join(r, s).collect()] == [(1, 7)]
    for bad in ((1, 5, 4), (1, -1, 4), (None, 1, 2)):
        with pytest.raises(ValueError):
            join.intersect_join(spark.createDataFrame([bad], "id long, lo long, hi long"), s)
