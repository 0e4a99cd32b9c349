"""What the sixth round mended."""

import numpy as np
import pytest
from test_round3 import against_sql

from spanjoin import workloads
from spanjoin.plans import join, sliced, tiles
from spanjoin.plans.store import HEAD


def cells(rng, n):
    """Objects of three loose clusters of cells, ids over many blocks."""
    return [(i << 18, int(a) + int(d)) for i in range(n) for a in rng.integers(0, 900, 3) for d in rng.choice(40, 6, replace=False)]


@pytest.mark.parametrize("met, batch", [(7, 3), (1 << 20, 10_000)])
def test_undecided_containers_without_rows_for_candidates(spark, monkeypatch, met, batch):
    """As plain joins find them; pairs are decided in other slices than those of their open candidates."""
    rng = np.random.default_rng(11)
    r, s = (spark.createDataFrame(cells(rng, 14), "id long, z long") for _ in (0, 1))
    covers = join.covered(r, s, join.Config(grouper="gap", max_gap=12, packer="raw"))
    outer, head = covers.outer.select(*HEAD), covers.inner.head.select(*HEAD)
    candidates = tiles.hull_candidates(outer, head)
    open_ = candidates.join(join.decided_pairs(candidates), ["r_id", "s_id"], "left_anti")
    expected = {(x.s_id, x.s_seq) for x in open_.collect()}
    monkeypatch.setattr(sliced, "MET", met)
    monkeypatch.setattr(sliced, "SLICE", 10)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
    try:
        got = [tuple(x) for x in sliced.undecided(outer, head).collect()]
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert sorted(got) == sorted(expected) and 0 < len(expected) < head.count()


def test_pages_have_no_row_for_a_cell_or_candidate(spark, tiny, monkeypatch):
    def never(*a, **b):
        raise AssertionError("cells or candidates as rows")

    for where, name in ((workloads, "box_cells"), (join, "hull_candidates")):
        monkeypatch.setattr(where, name, never)
    got, expected = against_sql(spark, tiny, "a12_pages_w2")
    assert got == expected and got[0][0] > 0


@pytest.mark.parametrize("how", [{"grouper": "gap", "packer": "raw"}, {"packer": "bz2"}, {"grouper": "hull", "refine_on": "spans"}, {"certainty": False, "packer": "raw"}])
@pytest.mark.parametrize("held, listed", [(0, 3), (32 << 20, 1 << 20)])
def test_objects_that_are_alike_are_tested_once(spark, monkeypatch, how, held, listed):
    """Copies get the pairs of the one that stands for them; another object with the same hull doesn't."""
    rng = np.random.default_rng(5)
    sides = []
    for _ in range(2):
        own = cells(rng, 8)
        own += [(own[0][0], 4000), (99, 4000), (99, 4007), (98, 4000), (98, 4003), (98, 4007)]
        sides.append([(i * 64 + copy, z) for i, z in own for copy in range(3)])
    monkeypatch.setattr(sliced, "HELD", held)
    monkeypatch.setattr(sliced, "LISTED", listed)
    r, s = (spark.createDataFrame(x, "id long, z long") for x in sides)
    got = sorted(tuple(x) for x in join.intersect_join(r, s, join.Config(**how)).collect())
    theirs = {}
    for i, z in sides[1]:
        theirs.setdefault(z, set()).add(i)
    assert got == sorted({(i, j) for i, z in sides[0] for j in theirs.get(z, ())}) and len(got) > 100


def test_classes_of_objects():
    import pyarrow as pa

    rows = [(7, 0, 1, b"a"), (7, 1, 5, b"b"), (8, 0, 1, b"a"), (9, 0, 1, b"a"), (9, 1, 5, b"b"), (10, 0, 1, b"c")]
    table = pa.table({"id": [x[0] for x in rows], "seq": pa.array([x[1] for x in rows], pa.int32()), **{c: [x[2] for x in rows] for c in ("lo", "hi", "n_white", "gap")}, "density": [0.5] * 6, "blob": [x[3] for x in rows]})
    alike = sliced.Alike(table)
    assert alike.rows.column("id").to_pylist() == [7, 7, 8, 10]
    place, member = alike.spread(np.array([10, 7, 7]))
    assert [(int(p), int(alike.all[m])) for p, m in zip(place, member, strict=True)] == [(0, 10), (1, 7), (1, 9), (2, 7), (2, 9)]


def test_bitmaps_of_many_containers_at_once():
    from spanjoin.functions import bitmap

    rng = np.random.default_rng(3)
    lists = [np.sort(rng.choice(400, 2 * n, replace=False)).reshape(-1, 2) + 1000 for n in (1, 5, 40, 1, 9)]
    flat = np.concatenate([*lists[:1], *lists])  # the first list stands for rows ahead of a slice
    ends = np.cumsum([len(lists[0]), *map(len, lists)])
    raw, at = bitmap.encode_many(flat[:, 0], flat[:, 1], ends)
    assert [raw[a:b].tobytes() for a, b in zip(at, at[1:])] == [bitmap.encode(x[:, 0], x[:, 1]) for x in lists]


@pytest.mark.parametrize("batch", [1, 7, 10_000])
def test_objects_are_grouped_as_their_spans_come(spark, tiny, monkeypatch, batch):
    """As from cells, without a shuffle of spans; objects go over many batches."""
    from spanjoin import catalog
    from spanjoin.operators import grouping

    w = catalog.W1_8
    expected = sorted(map(tuple, catalog.heads_of(w.cells(spark, tiny), "cost").collect())) if batch == 7 else None
    rows = [(0, i // 9 % 5, 100 * i, 100 * i + i % 3) for i in range(45)] + [(1, 4, 3, 4), (1, 5, 3, 4)]
    one = spark.createDataFrame(rows, "cls int, id long, lo long, hi long").coalesce(1)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", batch)
    try:
        cut = lambda lo, hi, *own: [i for i in range(len(lo) - 1) if lo[i] % 400 == 0]
        assert sorted(map(tuple, grouping.cut_group(one, cut, along=True).collect())) == sorted(map(tuple, grouping.cut_group(one, cut).collect()))
        if expected:
            monkeypatch.setattr(workloads, "box_cells", None)
            found = catalog.cost_heads(w, spark, tiny)
            assert sorted(map(tuple, found.collect())) == expected
            assert "collect_list" not in found._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
