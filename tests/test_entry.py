"""The driver contract, sources and streams on the smallest tables."""

import json

import duckdb
import pytest

import __spark_entry__ as driver

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_entry(spark):
    assert driver.entry(spark).count() == 266


def test_every_oracle_has_a_query():
    assert set(driver.oracle_sql()) <= set(driver.queries())


@pytest.mark.parametrize("name", ["m03_coalesce_w3", "m14_cost_group_raw_w3", "b01_gap32_w2", "m21_join_cost_gaplz_w2", "a11_funnel_w3_gap32", "src_cellgrid", "st_session", "st_stream_stream", "udf_bitmap_and", "agg_rollup"])
def test_queries_against_sql(spark, tiny, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    got = driver.queries()[name](spark, tiny)
    columns = sorted(got.columns)
    found = con.sql(driver.oracle_sql()[name])
    assert sorted(found.columns) == columns
    expected = [tuple(row[found.columns.index(c)] for c in columns) for row in found.fetchall()]
    assert sorted(map(repr, (tuple(row[c] for c in columns) for row in got.collect()))) == sorted(map(repr, expected))


def test_late_rows_are_dropped(spark, tmp_path):
    from pyspark.sql import functions as F

    from spanjoin.streaming.activity import drain

    for i, (hour, n) in enumerate([(1, 3), (9, 2), (10, 1), (2, 4), (20, 1)]):
        spark.range(n).selectExpr(f"timestamp_ntz'2024-01-01 {hour:02d}:30:00' as ts").coalesce(1).write.parquet(f"file://{tmp_path}/in/b{i}")
        (tmp_path / "in" / f"b{i}" / "_SUCCESS").unlink()
    files = sorted((tmp_path / "in").glob("b*/*.parquet"))
    flat = tmp_path / "flat"
    flat.mkdir()
    import os

    for i, f in enumerate(files):
        os.utime(f.rename(flat / f"{i}.parquet"), (1_700_000_000 + 100 * i,) * 2)
    rows = spark.readStream.schema("ts timestamp_ntz").option("maxFilesPerTrigger", 1).parquet(f"file://{flat}").withColumn("at", F.col("ts").cast("timestamp"))
    counts = rows.withWatermark("at", "2 hours").groupBy(F.window("at", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    got = {x.h: x.n for x in drain(counts.select(F.hour("w.start").alias("h"), "n"), "append", "late-test").collect()}
    assert got == {1: 3, 9: 2, 10: 1}


def test_bench_line_is_json():
    import bench

    # the corpus operators may be absent
    assert {x for x in bench.HEADLINE if x != "pipeline" and not x.startswith("op")} <= set(driver.queries())
    assert json.dumps(bench.HEADLINE)
