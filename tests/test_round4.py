"""What the fourth round mended."""

import random

import numpy as np
import pytest
from test_round3 import against_sql

from spanjoin.plans import join, sliced, store


def relations(spark, seed=5):
    """Objects of many small boxes and of a few long runs, and a few without a partner."""
    rng, out = random.Random(seed), []
    for _ in (0, 1):
        cells = {(i, z) for i in range(60) for _ in range(12) for a in [rng.randrange(1 << 14)] for z in range(a, a + rng.choice([1, 2, 5]))}
        cells |= {(60 + i, z) for i in range(3) for a in [rng.randrange(1 << 14)] for z in range(a, a + 700)}
        out.append(sorted(cells))
    pairs = sorted({(i, j) for i, z in out[0] for j, y in out[1] if z == y})
    return [spark.createDataFrame(x, "id long, z long") for x in out], pairs


@pytest.mark.parametrize("how", [
    {}, {"grouper": "hull", "refine_on": "spans"}, {"grouper": "hull", "packer": "raw", "certainty": False}, {"grouper": "gap", "max_gap": 40, "certainty": False, "order_by_density": False},
    {"grouper": "gap", "max_gap": 40, "packer": "raw"}, {"grouper": "gap", "max_gap": 300, "order_by_density": False}, {"grouper": "gap", "max_gap": 300, "certainty": False, "packer": "bz2"},
])
def test_a_join_makes_no_row_for_a_candidate(spark, monkeypatch, how):
    """Many slices, runs of few pieces; the pairs are those of the cells."""

    def never(*a):
        raise AssertionError("candidates as rows")

    (r, s), expected = relations(spark)
    monkeypatch.setattr(join, "hull_candidates", never)
    monkeypatch.setattr(sliced, "SLICE", 40)
    before = set(store._made)
    got = [tuple(x) for x in join.intersect_join(r, s, **how).collect()]
    assert sorted(got) == expected
    assert len([x for x in set(store._made) - before]) == 1


def test_runs_of_bounded_work(monkeypatch):
    """What a slice does at a time is bounded, and the parts add up to the whole."""
    import pyarrow as pa

    rng = np.random.default_rng(3)
    lo = np.sort(rng.integers(0, 5000, 400))
    piece = lambda i, side: (0, side, i, 0, int(lo[i]), int(lo[i]) + 3, 0, 0, 1.0, None, 1, None, np.array([lo[i], lo[i] + 3]).tobytes())
    types = [pa.int32(), pa.int32(), pa.int64(), pa.int32(), *[pa.int64()] * 4, pa.float64(), pa.string(), pa.int64(), pa.int64(), pa.binary()]
    ours, theirs = (pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*[piece(i, k) for i in range(k, 400, 2)], strict=True), types, strict=True)], sliced.NAMES) for k in (0, 1))
    expected = {(i, j) for i in range(0, 400, 2) for j in range(1, 400, 2) if abs(lo[i] - lo[j]) <= 3}
    for met, marked in ((2 << 20, 16 << 20), (16, 16 << 20), (16, 400)):
        monkeypatch.setattr(sliced, "MET", met)
        monkeypatch.setattr(sliced, "MARKED", marked)
        meeting = sliced._Meeting(sliced._Outer([ours]), 0, True, True, False)
        runs = list(meeting.runs(theirs))
        assert {(int(a), int(b)) for r, s in runs for a, b in zip(r, s, strict=True)} == expected
        assert len(runs) > 5 or met > 16


@pytest.mark.parametrize("name", ["m21_join_cost_gaplz_all_w1_8", "m21_join_gap_raw_w2", "m21_join_hull_spans_w5", "m20_refine_bitmaps_w2", "m21_join_hull_spans_w1", "m21_join_cost_gaplz_all_w1_9"])
def test_joins_equal_their_sql(spark, tiny, name):
    got, expected = against_sql(spark, tiny, name)
    assert got == expected and got


def test_a_bitmap_is_asked_for_all_spans_it_meets(monkeypatch):
    """One container for each object: both ways of asking give the pairs of the cells."""
    import pyarrow as pa

    from spanjoin.functions import bitmap

    rng, names = np.random.default_rng(9), sliced.NAMES
    types = [pa.int32(), pa.int32(), pa.int64(), pa.int32(), *[pa.int64()] * 4, pa.float64(), pa.string(), pa.int64(), pa.int64(), pa.binary()]
    cells = [np.unique(rng.integers(0, 4000, 30)) for _ in range(80)]

    def piece(i, side):
        z = cells[i]
        raw = bitmap.encode(z, z)
        own = ("raw", len(raw), int(z[0]) >> 3 << 3, raw) if side else (None, len(z), None, z.tobytes() * 2)
        return (0, side, i, 0, int(z[0]), int(z[-1]), 9, 9, 0.1, *own)

    ours, theirs = (pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*[piece(i, k) for i in range(k, 80, 2)], strict=True), types, strict=True)], names) for k in (0, 1))
    expected = {(i, j) for i in range(0, 80, 2) for j in range(1, 80, 2) if set(cells[i]) & set(cells[j])}
    for many, small in ((1, 1 << 20), (1, 8), (1 << 40, 8)):
        monkeypatch.setattr(sliced, "MANY", many)
        monkeypatch.setattr(sliced, "SMALL_BITMAP", small)
        meeting = sliced._Meeting(sliced._Outer([ours]), 0, False, True, False)
        assert {(int(a), int(b)) for r, s in meeting.runs(theirs) for a, b in zip(r, s, strict=True)} == expected
    assert 0 < len(expected) < 1600


def test_a_speed_up_stores_raw_bodies_compressed(spark, tiny):
    """And their row groups hold what a reader may take at once."""
    import glob

    import pyarrow.parquet as pq

    heads = spark.createDataFrame([(i, 0, 0, (1 << 20) - 1, 2, 0, 0, 2, 0.1, [(0, 0), ((1 << 20) - 1, (1 << 20) - 1)]) for i in range(300)], "id long, seq int, lo long, hi long, n_black long, n_white long, gap long, n_spans long, density double, spans array<struct<lo: long, hi: long>>").coalesce(1)
    path = store.shared_path(spark, "split")
    store.write_split(heads, "raw", path)
    meta = pq.ParquetFile(glob.glob(path.removeprefix("file:").replace("//", "/") + "/body/*.parquet")[0]).metadata
    assert meta.num_row_groups > 1 and meta.row_group(0).column(4).compression == "ZSTD"
    store.discard(path)


def test_certainty_over_arrays(spark):
    """As the columns decide."""
    from spanjoin.operators import certainty

    rng, rows = random.Random(1), []
    while len(rows) < 300:
        a, b = ((x, x + n, rng.choice([0, n // 2]), rng.choice([0, 1, 4])) for x in (rng.randrange(12), rng.randrange(12)) for n in (rng.randrange(9),))
        if a[0] <= b[1] and b[0] <= a[1]:
            rows.append((*a, *b))
    names = ["lo", "hi", "n_white", "gap"]
    df = spark.createDataFrame(rows, ", ".join(f"{p}{n} long" for p in ("r_", "s_") for n in names))
    columns = [x[0] for x in df.select(certainty.decide(certainty.head("r_"), certainty.head("s_"))).collect()]
    at = np.array(rows).T
    assert certainty.decided_arrays(dict(zip(names, at[:4], strict=True)), dict(zip(names, at[4:], strict=True))).tolist() == columns
    assert 0 < sum(columns) < 300


@pytest.mark.parametrize("key", ["w1", "w5"])
def test_cells_of_a_class_are_dealt_once(spark, tiny, key):
    """Their spans need no further shuffle."""
    from spanjoin.catalog import both
    from spanjoin.operators.spans import coalesce
    from spanjoin.workloads import SMALL

    plan = coalesce(both(SMALL[key], spark, tiny)[0], ("id",))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1
