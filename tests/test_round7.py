"""What the seventh round mended."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from test_round3 import against_sql

from spanjoin import catalog
from spanjoin.plans import tiles


def test_two_visitors_of_a_tile_never_meet(spark):
    """Of all pairs of heads that a tile deals together, one is at its own level; and the candidates are as by the nested loop."""
    rng = np.random.default_rng(7)
    sides = [spark.createDataFrame([(i, int(a), int(a + n)) for i, (a, n) in enumerate(zip(rng.integers(0, 3000, 90), rng.choice([0, 3, 40, 700], 90), strict=True))], "id long, lo long, hi long") for _ in (0, 1)]
    dealt = [tiles.roles(tiles.emit(x, tiles.levels_used(y)), i).withColumn("own", tiles.level_of(F.col("lo"), F.col("hi")) == F.col("level")) for i, (x, y) in enumerate((sides, sides[::-1]))]
    both = dealt[0].alias("r").join(dealt[1].alias("s"), ["level", "tile", "role"])
    assert both.where("not r.own and not s.own").isEmpty() and not both.where("r.own != s.own").isEmpty()
    found = [sorted((x.r_id, x.s_id) for x in tiles.hull_candidates(*sides, strategy).collect()) for strategy in ("tiled", "nested_loop")]
    assert found[0] == found[1] and len(found[0]) > 90


def test_containers_that_are_alike_are_tested_once(spark, tiny, monkeypatch):
    spans = lambda *x: [{"lo": a, "hi": b} for a, b in x]
    rows = [(0, 1, 5, 9, spans((5, 6), (9, 9))), (0, 2, 5, 9, spans((5, 6), (9, 9))), (0, 2, 20, 20, spans((20, 20))), (0, 3, 5, 9, spans((5, 5), (9, 9))), (1, 7, 6, 6, spans((6, 6))), (1, 8, 6, 6, spans((6, 6)))]
    heads = spark.createDataFrame(rows, "cls int, id long, lo long, hi long, spans array<struct<lo: long, hi: long>>")
    alike, members = catalog.kinds(heads, "lo", "hi", "spans")
    assert alike.count() == 4 and members.count() == len(rows)
    hits = catalog.met(alike, "spans").where(catalog.refine.spans_exist(F.col("r_spans"), F.col("s_spans")))
    assert hits.count() == 1
    assert sorted(map(tuple, catalog.of_kinds(hits, members).collect())) == [(1, 7), (1, 8), (2, 7), (2, 8)]
    got, expected = against_sql(spark, tiny, "m20b_spans_exist_w3")
    assert got == expected and len(got)


def test_nested_loop_takes_parts_of_blocks_and_wanted_columns(spark, tiny, monkeypatch):
    """Blocks are made once, not for each block of the other side, and only wanted columns go through the loop."""
    rng = np.random.default_rng(3)
    lists = [np.sort(rng.integers(0, 9000, n)) for n in (300, 129)]
    a, b = (pa.StructArray.from_arrays([pa.array(x), pa.array(x + rng.choice([0, 5, 300], len(x)))], ["lo", "hi"]) for x in lists)
    found = [np.concatenate(x) for x in zip(*tiles.tested_by_parts(a, b), strict=True)]
    assert sorted(zip(*found, strict=True)) == sorted(zip(*tiles.tested(a, b), strict=True)) and len(found[0]) > 129
    monkeypatch.setattr(tiles, "BLOCK", 100)
    name = "join_hull_nested_loop_w1_gap32"
    got, expected = against_sql(spark, tiny, name)
    assert got == expected and got
    plan = catalog.QUERIES[name](spark, tiny)._jdf.queryExecution().executedPlan().toString()
    assert "density" not in plan and plan.count("MapInArrow") == 1


@pytest.mark.parametrize("packer", ["raw", "gaplz"])
@pytest.mark.parametrize("short, crossed, opened", [(64, 1 << 18, 8 << 20), (9, 20, 30)])
def test_covers_are_held_against_each_other_many_at_a_time(monkeypatch, packer, short, crossed, opened):
    """As one by one, over covers that heads decide, that bitmaps decide and that are apart; slices of longer arrays too."""
    from spanjoin.functions import bitmap, packers, udfs

    rng, sides = np.random.default_rng(9), []
    for _ in (0, 1):
        covers = []
        for _ in range(120):
            cells, cover = np.unique(rng.integers(0, 160, rng.integers(1, 14))), []
            for part in np.split(cells, np.flatnonzero(np.diff(cells) > 12) + 1):
                raw, white = bitmap.encode(part, part), int(part[-1] - part[0] + 1 - len(part))
                cover.append({"lo": int(part[0]), "hi": int(part[-1]), "n_white": white, "gap": int(np.diff(part).max(initial=1)) - 1, "density": len(part) / float(part[-1] - part[0] + 1), "packer": packer, "raw_len": len(raw), "blob": packers.pack(packer, raw)})
            covers.append(cover)
        sides.append(pa.array(covers).slice(20))
    for name, value in (("SHORT", short), ("CROSSED", crossed), ("OPENED", opened)):
        monkeypatch.setattr(udfs, name, value)
    expected = [udfs._hit(x, y) for x, y in zip(*(s.to_pylist() for s in sides), strict=True)]
    found = udfs.covers_hit.func(*sides).to_pylist()
    assert found == expected and 10 < sum(found) < 90
    # most rows don't go one by one
    monkeypatch.setattr(udfs, "_hit", None)
    if short == 64:
        assert udfs.covers_hit.func(*sides).to_pylist() == expected


def test_whole_covers_that_are_alike_are_tested_once(spark, tiny):
    got, expected = against_sql(spark, tiny, "m19_covers_intersect_w3")
    assert got == expected and got


def test_candidates_are_counted_without_being_listed(spark, tiny, monkeypatch):
    """As by a nested loop, over many slices, from heads alone; the speed-up's spans come from boxes."""
    from spanjoin.operators import metrics
    from spanjoin.plans import sliced

    rng = np.random.default_rng(4)
    sides = [[(i, 0, int(a), int(a + n), 1, 1, 0, 1.0) for i, (a, n) in enumerate(zip(rng.integers(0, 3000, 80), rng.choice([0, 9, 900], 80), strict=True))] for _ in (0, 1)]
    outer, head = (spark.createDataFrame(x, "id long, seq int, lo long, hi long, n_white long, n_spans long, gap long, density double") for x in sides)
    monkeypatch.setattr(sliced, "SLICE", 20)
    monkeypatch.setattr(sliced._Meeting, "_candidates", None)
    expected = sum(a[2] <= b[3] and b[2] <= a[3] for a in sides[0] for b in sides[1])
    assert len(sliced.edges_of(outer, head)) > 4 and sliced.count_candidates(outer, head) == expected > 80
    monkeypatch.setattr(metrics, "speedup", lambda *sides: [x.columns for x in sides])
    assert catalog.QUERIES["a13_speedup_w2"](spark, tiny) == [["id", "lo", "hi"]] * 2
