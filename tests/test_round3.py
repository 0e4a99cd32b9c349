"""What the third round mended."""

import duckdb
import pytest

import __spark_entry__ as driver

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def against_sql(spark, folder, name):
    """The query's rows and those of its SQL."""
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    got = driver.queries()[name](spark, folder)
    columns = sorted(got.columns)
    con.execute(driver.oracle_sql()[name])
    at = [[x[0] for x in con.description].index(c) for c in columns]
    return sorted(tuple(x[c] for c in columns) for x in got.collect()), sorted(tuple(x[i] for i in at) for x in con.fetchall())


@pytest.mark.parametrize("name, table", [("sql_recursive_cte", "orders"), ("udtf_box_spans", "customer")])
def test_a_given_table_is_read(spark, tiny, name, table):
    got, expected = against_sql(spark, tiny, name)
    assert got == expected and got
    assert f"{table}.parquet" in driver.queries()[name](spark, tiny)._jdf.queryExecution().toString()


def test_nested_loop_goes_over_blocks(spark, monkeypatch):
    """Blocks of few heads, so that there are many, of every length; no join over single heads."""
    import random

    from spanjoin.plans import tiles

    rng = random.Random(7)
    rows = lambda: [(i, a, a + rng.randrange(1 << rng.choice([1, 5, 12, 30]))) for i in range(300) for a in [rng.randrange(1 << 30)]]
    monkeypatch.setattr(tiles, "BLOCK", 16)
    left, right = rows(), rows()
    r, s = (spark.createDataFrame(x, "id long, lo long, hi long") for x in (left, right))
    found = tiles.hull_candidates(r, s, "nested_loop")
    assert found.columns == ["r_id", "r_lo", "r_hi", "s_id", "s_lo", "s_hi"]
    assert sorted((x.r_id, x.s_id) for x in found.collect()) == sorted((a, b) for a, x, y in left for b, u, v in right if x <= v and u <= y)
    assert "r_b_lo" in found._jdf.queryExecution().executedPlan().toString()
    assert tiles.hull_candidates(r.limit(0), s, "nested_loop").count() == 0


def test_a_hull_test_is_timed_over_blocks(spark):
    from spanjoin.operators import metrics

    heads = spark.createDataFrame([(c, i * 10 ** (1 + c), i * 10 ** (1 + c) + 9) for c in (0, 1) for i in range(5000)], "cls int, lo long, hi long")
    row = metrics.calibration_cf(heads).first()
    # blocks apart from each other are not tested head by head
    assert 0 < row.tests < 5000 * 5000 and row.seconds_each > 0


@pytest.mark.parametrize("name", ["m19_covers_intersect_w3", "m20b_spans_exist_w3"])
def test_containers_meet_in_an_equi_join(spark, tiny, name):
    got, expected = against_sql(spark, tiny, name)
    assert got == expected and got
    plan = driver.queries()[name](spark, tiny)._jdf.queryExecution().optimizedPlan().toString()
    assert "_level" in plan or "level" in plan
    assert not [x for x in plan.split("\n") if "Join Inner, (" in x and " = " not in x]


def test_best_densities_are_summed_up_first(spark, tiny):
    got, expected = against_sql(spark, tiny, "m25_density_order_w3_gap32")
    assert got == expected and got
    assert "Window" not in driver.queries()["m25_density_order_w2_gap256"](spark, tiny)._jdf.queryExecution().optimizedPlan().toString().split("Join")[0]
