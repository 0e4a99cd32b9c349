"""Queries for every method, variant, baseline and measure, and their SQL over the same tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import curve
from .operators import certainty, cost, grouping, metrics, refine, spans, stats
from .operators import relational
from .plans import join, sqlapi, store, tiles
from .streaming import activity
from .workloads import SMALL, W1_8, W1_9, W1_10, W1_11, W2_HI, Workload, z_sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
V = stats.V


def query(name: str, sql: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


# ---- SQL of the building blocks ----


def cells_sql(w: Workload) -> str:
    return f"cells AS MATERIALIZED ({w.sql})"


def spans_sql(w: Workload) -> str:
    return f"""{cells_sql(w)},
        spans AS MATERIALIZED (SELECT cls, id, min(z) AS lo, max(z) AS hi FROM (SELECT *, z - row_number() OVER (PARTITION BY cls, id ORDER BY z) AS run FROM cells) GROUP BY cls, id, run),
        gapped AS MATERIALIZED (SELECT *, lo - lag(hi) OVER (PARTITION BY cls, id ORDER BY lo) - 1 AS before FROM spans)"""


def heads_sql(w: Workload, cut: str, source: str = "gapped") -> str:
    """``cut``: whether a span starts a new container."""
    return f"""{spans_sql(w)},
        cut AS (SELECT *, coalesce({cut}, FALSE) AS cuts FROM {source}),
        numbered AS (SELECT *, sum(CASE WHEN cuts THEN 1 ELSE 0 END) OVER (PARTITION BY cls, id ORDER BY lo) AS seq FROM cut),
        heads AS MATERIALIZED (SELECT cls, id, CAST(seq AS INTEGER) AS seq, min(lo) AS lo, max(hi) AS hi, CAST(sum(hi - lo + 1) AS BIGINT) AS n_black,
                  CAST(max(hi) - min(lo) + 1 - sum(hi - lo + 1) AS BIGINT) AS n_white,
                  CAST(coalesce(max(CASE WHEN cuts OR before IS NULL THEN NULL ELSE before END), 0) AS BIGINT) AS gap,
                  count(*) AS n_spans, CAST(sum(hi - lo + 1) AS DOUBLE) / CAST(max(hi) - min(lo) + 1 AS DOUBLE) AS density
                  FROM numbered GROUP BY cls, id, seq)"""


HEAD_OUT = "cls, id, seq, lo, hi, n_black, n_white, gap, n_spans, round(density, 9) AS density"


def quantiles_sql(v: int = V) -> str:
    return f"""ranked AS (SELECT cls, z, row_number() OVER (PARTITION BY cls ORDER BY z) AS r, count(*) OVER (PARTITION BY cls) AS n FROM cells),
        quantiles AS MATERIALIZED (SELECT cls, CAST(i AS INTEGER) AS i, z AS q FROM ranked, (SELECT range AS i FROM range({v + 1})) WHERE r = CASE WHEN i = 0 THEN 1 ELSE (i * n + {v} - 1) // {v} END)"""


def sigma_sql(lo: str, hi: str, cls: str, v: int = V) -> str:
    """The estimated share of the other class that a hull meets."""
    return f"""(SELECT sum(CASE WHEN b.q = a.q THEN CASE WHEN a.q BETWEEN {lo} AND {hi} THEN 1.0 ELSE 0.0 END
                  ELSE CAST(greatest(0, least({hi}, b.q) - greatest({lo}, a.q)) AS DOUBLE) / CAST(b.q - a.q AS DOUBLE) END) / {v}
                FROM quantiles a JOIN quantiles b ON a.cls = b.cls AND a.i + 1 = b.i WHERE a.cls = 1 - {cls})"""


BYTES = "(hi // 8 - lo // 8 + 1)"
PAIRS_SQL = "SELECT DISTINCT r.id AS r_id, s.id AS s_id FROM cells r JOIN cells s ON r.z = s.z WHERE r.cls = 0 AND s.cls = 1"
OVER = "r.cls = 0 AND s.cls = 1 AND r.lo <= s.hi AND s.lo <= r.hi"


def rounded(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 9) for c in cols})


def both(w: Workload, spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    cells = w.cells(spark, d)
    return tuple(cells.where(F.col("cls") == c).select("id", "z") for c in (0, 1))


def both_spans(w: Workload, spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Both classes without rows for cells, where the workload is made of boxes."""
    return tuple(w.spans(spark, d, c).select("id", "lo", "hi") for c in (0, 1)) if w.boxes else both(w, spark, d)


def models(cells: DataFrame, packer: str) -> dict[int, cost.CostModel]:
    return {c: cost.CostModel.of(stats.quantile_array(cells.where(F.col("cls") == 1 - c)), packer) for c in (0, 1)}


def heads_of(cells: DataFrame, grouper: str, nested: bool = False, packer: str = "gaplz") -> DataFrame:
    """``cells`` may be spans already."""
    found = spans.coalesce(cells) if "z" in cells.columns else cells
    if grouper == "cost":
        return grouping.cost_group(found, models(cells, packer), nested=nested)
    if grouper.startswith("gap"):
        return grouping.gap_group(found, int(grouper[3:]), nested=nested)
    return {"hull": grouping.hull_group, "black": grouping.black_group}[grouper](found, nested=nested)


def cost_heads(w: Workload, spark: SparkSession, d: str) -> DataFrame:
    """Containers by cost of objects that are made of boxes; their spans are neither stored nor dealt again, but made anew for each class's quantiles."""
    of = {c: cost.CostModel.of(stats.quantile_array(w.spans(spark, d, 1 - c)), "gaplz") for c in (0, 1)}
    return grouping.cost_group(w.spans(spark, d), of, along=True)


CUTS = {"gap32": "before > 32", "gap256": "before > 256", "gap2048": "before > 2048", "gap16384": "before > 16384", "black": "before > 0", "hull": "FALSE"}

# ---- methods ----

for key, w in SMALL.items():
    QUERIES[f"m01_cells_{key}"] = lambda spark, d, w=w: w.cells(spark, d)
    ORACLES[f"m01_cells_{key}"] = w.sql
    QUERIES[f"m03_coalesce_{key}"] = lambda spark, d, w=w: spans.coalesce(w.cells(spark, d))
    ORACLES[f"m03_coalesce_{key}"] = f"WITH {spans_sql(w)} SELECT cls, id, lo, hi FROM spans"
    QUERIES[f"m08_quantiles_{key}"] = lambda spark, d, w=w: stats.z_quantiles(w.cells(spark, d).where("cls = 0")).unionByName(stats.z_quantiles(w.cells(spark, d).where("cls = 1")).withColumn("i", F.col("i") + 1000))
    ORACLES[f"m08_quantiles_{key}"] = f"WITH {cells_sql(w)}, {quantiles_sql()} SELECT CAST(i + 1000 * cls AS INTEGER) AS i, q FROM quantiles"
    QUERIES[f"b05_cell_join_{key}"] = lambda spark, d, w=w: join.cell_join(*both(w, spark, d))
    ORACLES[f"b05_cell_join_{key}"] = f"WITH {cells_sql(w)} {PAIRS_SQL}"
    QUERIES[f"a01_dataset_{key}"] = lambda spark, d, w=w: metrics.dataset(w.cells(spark, d), w.bits, w.dims)
    ORACLES[f"a01_dataset_{key}"] = f"WITH {cells_sql(w)} SELECT cls, count(*) AS n_cells, count(DISTINCT id) AS n_objects, CAST({1 << w.bits * w.dims} AS BIGINT) AS space FROM cells GROUP BY cls"
    QUERIES[f"a02_span_hist_{key}"] = lambda spark, d, w=w: metrics.length_hist(spans.coalesce(w.cells(spark, d)))
    ORACLES[f"a02_span_hist_{key}"] = f"WITH {spans_sql(w)} SELECT CAST(length(bin(hi - lo + 1)) - 1 AS INTEGER) AS log2, count(*) AS n FROM spans GROUP BY 1"
    QUERIES[f"a02_gap_hist_{key}"] = lambda spark, d, w=w: metrics.gap_hist(spans.coalesce(w.cells(spark, d)))
    ORACLES[f"a02_gap_hist_{key}"] = f"WITH {spans_sql(w)} SELECT CAST(length(bin(before)) - 1 AS INTEGER) AS log2, count(*) AS n FROM gapped WHERE before IS NOT NULL GROUP BY 1"

for key in ("w1", "w2", "w3", "w4"):
    w = SMALL[key]
    for g, cut in CUTS.items():
        QUERIES[f"b01_{g}_{key}" if g.startswith("gap") else f"b0{3 if g == 'hull' else 4}_{g}_{key}"] = lambda spark, d, w=w, g=g: rounded(heads_of(w.cells(spark, d), g), "density")
        ORACLES[f"b01_{g}_{key}" if g.startswith("gap") else f"b0{3 if g == 'hull' else 4}_{g}_{key}"] = f"WITH {heads_sql(w, cut)} SELECT {HEAD_OUT} FROM heads"

for key in ("w1", "w2", "w3", "w4", "w5"):
    w = SMALL[key]
    for label, how in {"gap_raw": {"grouper": "gap", "max_gap": 256, "packer": "raw"}, "cost_gaplz": {}, "cost_bz2": {"packer": "bz2"}, "black": {"grouper": "black"}, "hull_spans": {"grouper": "hull", "refine_on": "spans"}}.items():
        if key in ("w4", "w5") and label in ("cost_bz2", "black", "gap_raw") or key == "w5" and label == "cost_gaplz":
            continue
        QUERIES[f"m21_join_{label}_{key}"] = lambda spark, d, w=w, how=how: join.intersect_join(*both_spans(w, spark, d), checked=True, **how)
        ORACLES[f"m21_join_{label}_{key}"] = f"WITH {cells_sql(w)} {PAIRS_SQL}"

# Whole tables: all lines at four resolutions, and the fine market.
for key, w in {"w1_8": W1_8, "w1_9": W1_9, "w1_10": W1_10, "w1_11": W1_11, "w2_hi": W2_HI}.items():
    QUERIES[f"m03_coalesce_all_{key}"] = lambda spark, d, w=w: w.spans(spark, d)
    ORACLES[f"m03_coalesce_all_{key}"] = f"WITH {spans_sql(w)} SELECT cls, id, lo, hi FROM spans"
    QUERIES[f"b01_gap256_all_{key}"] = lambda spark, d, w=w: rounded(heads_of(w.cells(spark, d), "gap256"), "density")
    ORACLES[f"b01_gap256_all_{key}"] = f"WITH {heads_sql(w, CUTS['gap256'])} SELECT {HEAD_OUT} FROM heads"
    QUERIES[f"m14_cost_group_gaplz_all_{key}"] = lambda spark, d, w=w: rounded(cost_heads(w, spark, d), "density")
    for label, how in {"gap_raw": {"grouper": "gap", "max_gap": 256, "packer": "raw"}, "cost_gaplz": {}}.items():
        QUERIES[f"m21_join_{label}_all_{key}"] = lambda spark, d, w=w, how=how: join.intersect_join(*both_spans(w, spark, d), checked=True, **how)
        ORACLES[f"m21_join_{label}_all_{key}"] = f"WITH {cells_sql(w)} {PAIRS_SQL}"

W2, W3 = SMALL["w2"], SMALL["w3"]
for label, how in {
    "no_certainty": {"certainty": False}, "no_density_order": {"order_by_density": False}, "nested_loop": {"strategy": "nested_loop"}, "broadcast": {"strategy": "broadcast"},
    "range_partition": {"strategy": "range_partition"}, "zlib": {"packer": "zlib"}, "size_bound": {"grouper": "size"}, "error_bound": {"grouper": "error"},
    "approx_stats": {"statistics": "approx"}, "overlap_cells": {"overlap": "cells"}, "capped": {"grouper": "hull", "max_container_bytes": 256},
}.items():
    QUERIES[f"m21_variant_{label}_w3"] = lambda spark, d, how=how: join.intersect_join(*both(W3, spark, d), checked=True, **how)
    ORACLES[f"m21_variant_{label}_w3"] = f"WITH {cells_sql(W3)} {PAIRS_SQL}"
QUERIES["b11_no_hull_filter_w3"] = lambda spark, d: join.intersect_join(*both(W3, spark, d), checked=True, grouper="hull", hull=False, certainty=False, order_by_density=False, refine_on="spans")
ORACLES["b11_no_hull_filter_w3"] = f"WITH {cells_sql(W3)} {PAIRS_SQL}"


@query("m02_z_roundtrip", f"SELECT o_orderkey, {z_sql(['(o_orderkey % 1024)', '(o_custkey % 1024)'], 10)} AS z, o_orderkey % 1024 AS x, o_custkey % 1024 AS y FROM orders")
def m02(spark, d):
    rows = spark.read.parquet(f"{d}/orders.parquet").select("o_orderkey", curve.z_encode(F.col("o_orderkey") % 1024, F.col("o_custkey") % 1024, bits=10).alias("z"))
    x, y = curve.z_decode("z", 2, 10)
    return rows.select("o_orderkey", "z", x.alias("x"), y.alias("y"))


@query("m02b_box_spans_w2", f"WITH {spans_sql(W2)} SELECT cls, id, lo, hi FROM spans")
def m02b(spark, d):
    """W2's boxes by dyadic subdivision, without listing cells."""
    people = spark.read.parquet(f"{d}/customer.parquet").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select("c_custkey", F.when(F.col("c_mktsegment") == "BUILDING", 0).otherwise(1).alias("cls"))
    rows = spark.read.parquet(f"{d}/orders.parquet").join(people, F.col("o_custkey") == F.col("c_custkey"))
    x = F.floor(F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")) / 4)
    rows = rows.select("cls", F.col("o_custkey").alias("id"), x.alias("x"), F.expr("cast(floor(o_totalprice) as bigint) div 512").alias("y"), (1 + F.col("o_orderkey") % 7).alias("a"), (1 + F.col("o_orderkey") % 5).alias("b"))
    return spans.normalise(curve.box_spans(rows, ["cls", "id"], ["x", "y"], ["a", "b"], 10))


@query("m03b_normalise_w1", f"WITH {spans_sql(SMALL['w1'])} SELECT cls, id, lo, hi FROM spans")
def m03b(spark, d):
    found = spans.coalesce(SMALL["w1"].cells(spark, d))
    return spans.normalise(found.unionByName(found.withColumn("hi", F.col("lo"))))


@query("m03_coalesce_blocks_w1", f"WITH {spans_sql(SMALL['w1'])} SELECT cls, id, lo, hi FROM spans")
def m03_blocks(spark, d):
    return spans.coalesce(SMALL["w1"].cells(spark, d), block_bits=12)


@query("m04_describe_w3", f"WITH {heads_sql(W3, CUTS['gap256'])} SELECT {HEAD_OUT} FROM heads")
def m04(spark, d):
    rows = heads_of(W3.cells(spark, d), "gap256", nested=True)
    return rows.select("cls", "id", "seq", spans.describe(F.col("spans")).alias("d")).select("cls", "id", "seq", "d.lo", "d.hi", "d.n_black", "d.n_white", "d.gap", "d.n_spans", F.round("d.density", 9).alias("density"))


BITS_SQL = f"""WITH {heads_sql(W3, CUTS['gap32'])},
    bytes AS (SELECT cls, id, seq, b, CAST(sum(CASE WHEN c.z IS NULL THEN 0 ELSE 1 << CAST(7 - c.z % 8 AS INTEGER) END) AS BIGINT) AS v
              FROM (SELECT cls, id, seq, lo, hi, unnest(range(lo // 8, hi // 8 + 1)) AS b FROM heads) h LEFT JOIN cells c USING (cls, id)
              WHERE c.z BETWEEN h.lo AND h.hi AND c.z // 8 = b GROUP BY ALL),
    every AS (SELECT h.cls, h.id, h.seq, h.b, coalesce(v, 0) AS v FROM (SELECT cls, id, seq, unnest(range(lo // 8, hi // 8 + 1)) AS b FROM heads) h LEFT JOIN bytes USING (cls, id, seq, b))
    SELECT cls, id, seq, lower(string_agg(printf('%02x', v), '' ORDER BY b)) AS bitmap, count(*) AS raw_len FROM every GROUP BY cls, id, seq"""


@query("m05_bitmap_w3", BITS_SQL)
def m05(spark, d):
    found = refine.bitmaps(heads_of(W3.cells(spark, d), "gap32", nested=True), ["cls", "id", "seq"])
    return found.select("cls", "id", "seq", F.lower(F.hex("blob")).alias("bitmap"), "raw_len")


@query("m05_bitmap_decode_w3", f"WITH {spans_sql(W3)} SELECT cls, id, lo, hi FROM spans")
def m05_decode(spark, d):
    """Containers' bitmaps decoded to spans again; neighbours in one object never touch."""
    heads = heads_of(W3.cells(spark, d), "gap256", nested=True)
    rows = refine.bitmaps(heads, ["cls", "id", "seq"], "gaplz").join(heads.select("cls", "id", "seq", "lo"), ["cls", "id", "seq"])
    from .functions.udfs import bitmap_spans

    return rows.select("cls", "id", F.explode(bitmap_spans("lo", "packer", "raw_len", "blob")).alias("s")).select("cls", "id", "s.lo", "s.hi")


@query("m06_nested_store_w2", f"WITH {heads_sql(W2, CUTS['gap256'])} SELECT 0 AS one, id, seq, lo, hi, gap FROM heads WHERE cls = 1")
def m06(spark, d):
    heads = heads_of(W2.cells(spark, d), "gap256", nested=True).where("cls = 1").drop("cls")
    path = store.shared_path(spark, "nested")
    store.write_nested(store.nested(heads, refine.bitmaps(heads, ["id", "seq"], "gaplz")), path)
    return store.read_nested(spark, path, ["seq", "lo", "hi", "gap"]).select(F.lit(0).alias("one"), "id", "seq", "lo", "hi", "gap")


MET = "EXISTS (SELECT 1 FROM heads r WHERE r.cls = 0 AND r.lo <= s.hi AND s.lo <= r.hi)"


@query("m06b_split_store_w2", f"WITH {heads_sql(W2, CUTS['gap256'])} SELECT id, seq, {BYTES} AS raw_len FROM heads s WHERE cls = 1 AND {MET}")
def m06b(spark, d):
    """Bodies are read only of the containers that meet one of the other relation."""
    path = store.shared_path(spark, "split")
    heads = store.materialise(heads_of(W2.cells(spark, d), "gap256", nested=True), "heads")
    store.write_split(heads.where("cls = 1"), "gaplz", path)
    head, body = store.read_split(spark, path)
    met = tiles.hull_candidates(heads.where("cls = 0").select(*store.HEAD), head)
    return store.load_body(body, met.select(F.col("s_id").alias("id"), F.col("s_seq").alias("seq"))).select("id", "seq", "raw_len")


@query("sink_nested", f"WITH {heads_sql(W3, CUTS['gap256'])} SELECT id, count(*) AS containers, CAST(sum({BYTES}) AS BIGINT) AS raw_bytes, CAST(sum(n_white) AS BIGINT) AS white FROM heads WHERE cls = 0 GROUP BY id")
def sink_nested(spark, d):
    """A nested store written, its packed bitmaps read back and opened."""
    from .functions.udfs import unpack_blob

    heads = heads_of(W3.cells(spark, d), "gap256", nested=True).where("cls = 0").drop("cls")
    path = store.shared_path(spark, "nested")
    store.write_nested(store.nested(heads, refine.bitmaps(heads, ["id", "seq"], "zlib")), path)
    rows = store.read_nested(spark, path, ["n_white", "packer", "raw_len", "blob"])
    return rows.groupBy("id").agg(F.count("*").alias("containers"), F.sum(F.octet_length(unpack_blob("packer", "raw_len", "blob"))).cast("bigint").alias("raw_bytes"), F.sum("n_white").alias("white"))


@query("sink_split", f"WITH {spans_sql(W3)} SELECT id, lo, hi FROM spans WHERE cls = 1")
def sink_split(spark, d):
    """Heads and bodies written apart, and all bodies decoded to spans again."""
    from .functions.udfs import bitmap_spans

    path = store.shared_path(spark, "split")
    store.write_split(heads_of(W3.cells(spark, d), "gap2048", nested=True).where("cls = 1"), "bz2", path)
    head, body = store.read_split(spark, path)
    return body.join(head.select("id", "seq", "lo"), ["id", "seq"]).select("id", F.explode(bitmap_spans("lo", "packer", "raw_len", "blob")).alias("s")).select("id", "s.lo", "s.hi")


def packed(spark, d, packer):
    """Every bitmap of W2's gap-limited cover, packed, unpacked and compared by digest."""
    from .functions.udfs import unpack_blob

    heads = heads_of(W2.cells(spark, d), "gap16384", nested=True)
    raw = refine.bitmaps(heads, ["cls", "id", "seq"]).select("cls", "id", "seq", F.md5("blob").alias("raw_md5"), "raw_len")
    got = refine.bitmaps(heads, ["cls", "id", "seq"], packer)
    return got.select("cls", "id", "seq", F.md5(unpack_blob("packer", "raw_len", "blob")).alias("back_md5")).join(raw, ["cls", "id", "seq"]).select("cls", "id", "seq", "raw_len", (F.col("back_md5") == F.col("raw_md5")).alias("lossless"))


for p in ("raw", "bz2", "gaplz", "zlib"):
    name = {"raw": "b08_packer_raw_w2", "bz2": "b09_packer_bz2_w2", "gaplz": "m07_packer_gaplz_w2", "zlib": "b10_packer_zlib_w2"}[p]
    QUERIES[name] = lambda spark, d, p=p: packed(spark, d, p)
    ORACLES[name] = f"WITH {heads_sql(W2, CUTS['gap16384'])} SELECT cls, id, seq, {BYTES} AS raw_len, TRUE AS lossless FROM heads"


def blobs(spark, d, name, key, text, packer):
    """Texts as plain bytes, packed and unpacked again."""
    from .functions.udfs import pack_blob, unpack_blob

    rows = spark.read.parquet(f"{d}/{name}.parquet").select(key, F.col(text).cast("binary").alias("raw"))
    sized = rows.select(key, "raw", F.octet_length("raw").cast("long").alias("raw_len"))
    return sized.select(key, "raw_len", (unpack_blob(F.lit(packer), "raw_len", pack_blob(F.lit(packer), "raw")) == F.col("raw")).alias("lossless"))


for p in ("raw", "bz2", "gaplz", "zlib"):
    for name, k, text in (("pages", "page_id", "html"), ("documents", "doc_id", "text")):
        label = f"w6_blobs_{p}" if name == "pages" else f"w6_{name}_{p}"
        QUERIES[label] = lambda spark, d, x=(name, k, text, p): blobs(spark, d, *x)
        ORACLES[label] = f"SELECT {k}, strlen({text}) AS raw_len, CASE WHEN {text} IS NOT NULL THEN TRUE END AS lossless FROM {name}"


for key in ("w1", "w2", "w3"):
    w = SMALL[key]
    SIGMA = f"WITH {heads_sql(w, CUTS['gap2048'])}, {quantiles_sql()}, priced AS (SELECT *, {sigma_sql('heads.lo', 'heads.hi', 'heads.cls')} AS sigma FROM heads)"

    def sigma(spark, d, w=w):
        cells = w.cells(spark, d)
        heads = heads_of(cells, "gap2048")
        q = {c: stats.quantile_array(cells.where(F.col("cls") == 1 - c)) for c in (0, 1)}
        return heads.withColumn("sigma", F.when(F.col("cls") == 0, stats.selectivity(F.col("lo"), F.col("hi"), q[0])).otherwise(stats.selectivity(F.col("lo"), F.col("hi"), q[1])))

    QUERIES[f"m09_selectivity_{key}"] = lambda spark, d, f=sigma: f(spark, d).select("cls", "id", "seq", F.round("sigma", 9).alias("sigma"))
    ORACLES[f"m09_selectivity_{key}"] = f"{SIGMA} SELECT cls, id, seq, round(sigma, 9) AS sigma FROM priced"
    for p in ("raw", "bz2", "gaplz", "zlib"):
        c = cost.CURVES[p]

        def priced(spark, d, f=sigma, c=c):
            ev = cost.eval_cost(cost.n_bytes(F.col("lo"), F.col("hi")), c)
            n = F.lit(1000.0)
            return f(spark, d).select("cls", "id", "seq", F.round(ev, 9).alias("eval"), F.round(cost.filter_cost(n), 9).alias("filter"), F.round(cost.refine_cost(n, F.col("sigma"), ev), 6).alias("refine"), F.round(cost.join_cost(n, F.col("sigma"), ev), 6).alias("total"))

        QUERIES[f"m10_m13_cost_{p}_{key}"] = priced
        ORACLES[f"m10_m13_cost_{p}_{key}"] = f"{SIGMA} SELECT cls, id, seq, round({c.sql(BYTES)}, 9) AS eval, CAST(round(1000.0 * {cost.C_F}, 9) AS DOUBLE) AS filter, round(1000.0 * sigma * ({c.sql(BYTES)}), 6) AS refine, round(1000.0 * ({cost.C_F} + sigma * ({c.sql(BYTES)})), 6) AS total FROM priced"
        QUERIES[f"m14_cost_group_{p}_{key}"] = lambda spark, d, w=w, p=p: rounded(heads_of(w.cells(spark, d), "cost", packer=p), "density")


def cost_group_sql(w: Workload, packer: str) -> str:
    """The grouper as a recursive query: a segment of spans becomes its two parts while they are cheaper."""
    price = lambda lo, hi, flo, fhi: f"({cost.C_F} + ({fhi} - {flo}) / {V}.0 * ({cost.CURVES[packer].sql(f'({hi} // 8 - {lo} // 8 + 1)')}))"
    share = "(SELECT sum(CASE WHEN b.q = a.q THEN 0.0 ELSE least(1.0, greatest(0.0, CAST(s.{x} - a.q AS DOUBLE) / CAST(b.q - a.q AS DOUBLE))) END) FROM quantiles a JOIN quantiles b ON a.cls = b.cls AND a.i + 1 = b.i WHERE a.cls = 1 - s.cls)"
    return f"""WITH RECURSIVE {spans_sql(w)}, {quantiles_sql()},
        p AS MATERIALIZED (SELECT cls, id, lo, hi, row_number() OVER (PARTITION BY cls, id ORDER BY lo) AS ix, lead(lo) OVER (PARTITION BY cls, id ORDER BY lo) - hi AS g,
                  {share.format(x='lo')} AS flo, {share.format(x='hi')} AS fhi FROM spans s),
        u AS MATERIALIZED (SELECT *, (id * 2 + cls) * 10000000 + ix AS at FROM p),
        seg(cls, id, s, e, done) AS (
            SELECT cls, id, min(ix), max(ix), FALSE FROM p GROUP BY cls, id
            UNION ALL
            SELECT cls, id, CASE WHEN part = 2 THEN m + 1 ELSE s END, CASE WHEN part = 1 THEN m ELSE e END, part = 0
            FROM (SELECT t.cls, t.id, t.s, t.e, t.m, {price('ps.lo', 'pe.hi', 'ps.flo', 'pe.fhi')} AS whole,
                         {price('ps.lo', 'pm.hi', 'ps.flo', 'pm.fhi')} + {price('pn.lo', 'pe.hi', 'pn.flo', 'pe.fhi')} AS parts
                  FROM (SELECT seg.cls, seg.id, seg.s, seg.e, (seg.id * 2 + seg.cls) * 10000000 AS base, arg_max(p.ix, p.g * 1000000 - p.ix) AS m
                        FROM seg JOIN p ON p.cls = seg.cls AND p.id = seg.id AND p.ix >= seg.s AND p.ix < seg.e WHERE NOT seg.done GROUP BY ALL) t
                  JOIN u ps ON ps.at = t.base + t.s JOIN u pe ON pe.at = t.base + t.e JOIN u pm ON pm.at = t.base + t.m JOIN u pn ON pn.at = t.base + t.m + 1) x,
                 (SELECT range AS part FROM range(3)) WHERE CASE WHEN parts < whole THEN part > 0 ELSE part = 0 END),
        leaf AS (SELECT cls, id, s, e FROM seg WHERE done OR s = e),
        gaps AS (SELECT leaf.cls, leaf.id, leaf.s, max(p.g) - 1 AS gap FROM leaf JOIN p ON p.cls = leaf.cls AND p.id = leaf.id AND p.ix >= leaf.s AND p.ix < leaf.e GROUP BY ALL)
        SELECT l.cls, l.id, CAST(row_number() OVER (PARTITION BY l.cls, l.id ORDER BY l.s) - 1 AS INTEGER) AS seq, min(p.lo) AS lo, max(p.hi) AS hi, CAST(sum(p.hi - p.lo + 1) AS BIGINT) AS n_black,
               CAST(max(p.hi) - min(p.lo) + 1 - sum(p.hi - p.lo + 1) AS BIGINT) AS n_white, CAST(coalesce(any_value(gaps.gap), 0) AS BIGINT) AS gap, count(*) AS n_spans,
               round(CAST(sum(p.hi - p.lo + 1) AS DOUBLE) / CAST(max(p.hi) - min(p.lo) + 1 AS DOUBLE), 9) AS density
        FROM leaf l JOIN p ON p.cls = l.cls AND p.id = l.id AND p.ix BETWEEN l.s AND l.e LEFT JOIN gaps ON gaps.cls = l.cls AND gaps.id = l.id AND gaps.s = l.s GROUP BY l.cls, l.id, l.s"""


for key in ("w1", "w2", "w3"):
    for p in ("raw", "bz2", "gaplz", "zlib"):
        ORACLES[f"m14_cost_group_{p}_{key}"] = cost_group_sql(SMALL[key], p)


@query("m15_sql_decompose_w3", f"SELECT * EXCLUDE (cls) FROM ({cost_group_sql(W3, 'gaplz')}) WHERE cls = 0")
def m15(spark, d):
    """The grouper as an aggregate within SQL."""
    cells = W3.cells(spark, d)
    model = cost.CostModel.of(stats.quantile_array(cells.where("cls = 1")))
    return rounded(sqlapi.decompose_sql(spans.coalesce(cells).where("cls = 0"), model), "density")


@query("m16_prepare_w3", f"WITH {spans_sql(W3)} SELECT id, count(*) AS n_spans, CAST(sum(hi - lo + 1) AS BIGINT) AS n_black FROM spans WHERE cls = 1 GROUP BY id")
def m16(spark, d):
    r, s = both(W3, spark, d)
    made = join.prepare(s, stats.quantile_array(r), join.Config(), checked=True)
    return made.head.groupBy("id").agg(F.sum("n_spans").alias("n_spans"), F.sum("n_black").alias("n_black"))


@query("m17_cover_outer_w3", f"WITH {spans_sql(W3)} SELECT id, count(*) AS n_spans, CAST(sum(hi - lo + 1) AS BIGINT) AS n_black FROM spans WHERE cls = 0 GROUP BY id")
def m17(spark, d):
    r, s = both(W3, spark, d)
    return join.cover_outer(r, stats.quantile_array(s), join.Config(), checked=True).groupBy("id").agg(F.sum("n_spans").alias("n_spans"), F.sum("n_black").alias("n_black"))


def candidates(w: Workload, spark, d, g: str, strategy: str, columns: tuple[str, ...] | None = None) -> DataFrame:
    found = w.spans(spark, d)
    heads = heads_of(found, g)
    if strategy == "nested_loop":
        # both sides are read twice, to find ranges for the blocks and to make them
        heads = store.materialise(heads.select("cls", *store.HEAD) if columns is None else heads.select("cls", "lo", "hi", *columns), "heads")
        return tiles.hull_candidates(heads.where("cls = 0").drop("cls"), heads.where("cls = 1").drop("cls"), strategy, columns=columns)
    side = lambda c: heads.where(F.col("cls") == c).select(*store.HEAD)
    q = stats.quantile_array(found.where("cls = 1"), v=16) if strategy == "range_partition" else None
    return tiles.hull_candidates(side(0), side(1), strategy, q, columns)


for key, g in (("w1", "gap32"), ("w1", "gap256"), ("w2", "gap32"), ("w2", "gap16384"), ("w3", "gap256")):
    for strategy in ("tiled", "nested_loop", "broadcast", "range_partition"):
        if strategy != "tiled" and g == "gap16384":
            continue
        name = {"tiled": "join_hull_tiled", "nested_loop": "join_hull_nested_loop", "broadcast": "m18_hull_broadcast", "range_partition": "m18_hull_range_partition"}[strategy]
        QUERIES[f"{name}_{key}_{g}"] = lambda spark, d, w=SMALL[key], g=g, s=strategy: candidates(w, spark, d, g, s, ("id", "seq"))
        ORACLES[f"{name}_{key}_{g}"] = f"WITH {heads_sql(SMALL[key], CUTS[g])} SELECT r.id AS r_id, r.seq AS r_seq, s.id AS s_id, s.seq AS s_seq FROM heads r JOIN heads s ON {OVER}"

BLACK = {
    "black_black": "r.n_white = 0 AND s.n_white = 0",
    "longer_than_gap": "(r.n_white = 0 AND r.hi - r.lo + 1 > s.gap) OR (s.n_white = 0 AND s.hi - s.lo + 1 > r.gap)",
    "black_hits_end": "(r.n_white = 0 AND (s.lo BETWEEN r.lo AND r.hi OR s.hi BETWEEN r.lo AND r.hi)) OR (s.n_white = 0 AND (r.lo BETWEEN s.lo AND s.hi OR r.hi BETWEEN s.lo AND s.hi))",
    "shared_end": "r.lo = s.lo OR r.hi = s.hi OR r.lo = s.hi OR r.hi = s.lo",
    "too_little_white": "r.n_white + s.n_white < least(r.hi, s.hi) - greatest(r.lo, s.lo) + 1",
}
ANY = " OR ".join(f"({x})" for x in BLACK.values())
for key, g in (("w1", "gap32"), ("w2", "gap256"), ("w3", "gap32")):
    HITS = f"WITH {heads_sql(SMALL[key], CUTS[g])}"
    for test, f in certainty.TESTS.items():
        QUERIES[f"m23_{test}_{key}_{g}"] = lambda spark, d, w=SMALL[key], g=g, f=f: candidates(w, spark, d, g, "tiled").where(f(certainty.head("r_"), certainty.head("s_"))).select("r_id", "r_seq", "s_id", "s_seq")
        ORACLES[f"m23_{test}_{key}_{g}"] = f"{HITS} SELECT r.id AS r_id, r.seq AS r_seq, s.id AS s_id, s.seq AS s_seq FROM heads r JOIN heads s ON {OVER} WHERE {BLACK[test]}"
    QUERIES[f"m24_decided_{key}_{g}"] = lambda spark, d, w=SMALL[key], g=g: join.decided_pairs(candidates(w, spark, d, g, "tiled"))
    ORACLES[f"m24_decided_{key}_{g}"] = f"{HITS} SELECT DISTINCT r.id AS r_id, s.id AS s_id FROM heads r JOIN heads s ON {OVER} WHERE {ANY}"
    QUERIES[f"m25_density_order_{key}_{g}"] = lambda spark, d, w=SMALL[key], g=g: rounded(join.best_densities(candidates(w, spark, d, g, "tiled")), "best")
    ORACLES[f"m25_density_order_{key}_{g}"] = f"{HITS} SELECT r.id AS r_id, s.id AS s_id, round(max(r.density * s.density), 9) AS best FROM heads r JOIN heads s ON {OVER} GROUP BY ALL"
    QUERIES[f"a11_funnel_{key}_{g}"] = lambda spark, d, w=SMALL[key], g=g: metrics.funnel(candidates(w, spark, d, g, "tiled"))
    counts = ", ".join(f"CAST(sum(CASE WHEN {x} THEN 1 ELSE 0 END) AS BIGINT) AS {t}" for t, x in BLACK.items())
    ORACLES[f"a11_funnel_{key}_{g}"] = f"""{HITS}, c AS (SELECT r.id AS r_id, s.id AS s_id, {', '.join(f'({x}) AS {t}' for t, x in BLACK.items())} FROM heads r JOIN heads s ON {OVER})
        SELECT count(*) AS candidates, count(DISTINCT (r_id, s_id)) AS pairs, (SELECT count(*) FROM (SELECT DISTINCT r_id, s_id FROM c WHERE {' OR '.join(BLACK)})) AS decided_pairs,
               {', '.join(f'CAST(sum(CASE WHEN {t} THEN 1 ELSE 0 END) AS BIGINT) AS {t}' for t in BLACK)} FROM c"""


def kinds(heads: DataFrame, *what: str) -> tuple[DataFrame, DataFrame]:
    """Rows that are alike in ``cls`` and ``what``, as one with an ``id`` of its own; and the objects of each, ``cls``, ``kind``, ``id``. A coarse grid has many alike."""
    # the numbers are written, as another run might give others
    alike = store.materialise(heads.select("cls", *what).distinct().withColumn("id", F.monotonically_increasing_id()), "kinds")
    return alike, heads.select("cls", *what, "id").join(alike.withColumnRenamed("id", "kind"), ["cls", *what]).select("cls", "kind", "id")


def of_kinds(pairs: DataFrame, members: DataFrame) -> DataFrame:
    """``r_id``, ``s_id`` of the objects of pairs of kinds."""
    ours, theirs = (members.where(F.col("cls") == c).select(F.col("kind").alias(f"{p}_kind"), F.col("id").alias(f"{p}_id")) for c, p in enumerate("rs"))
    return pairs.select(F.col("r_id").alias("r_kind"), F.col("s_id").alias("s_kind")).join(ours, "r_kind").join(theirs, "s_kind").select("r_id", "s_id")


def met(heads: DataFrame, *more: str) -> DataFrame:
    """Containers of both classes whose hulls meet, by tiles."""
    side = lambda c: heads.where(F.col("cls") == c).select("id", "lo", "hi", *more)
    return tiles.hull_candidates(side(0), side(1))


@query("m19_covers_intersect_w3", f"WITH {cells_sql(W3)} {PAIRS_SQL}")
def m19(spark, d):
    """The object predicate on whole nested covers: objects with containers whose hulls meet, then one pass over both covers. Objects whose covers are alike are tested once."""
    from .functions.udfs import covers_hit

    heads = store.materialise(heads_of(W3.cells(spark, d), "gap256", nested=True), "heads")
    cover = store.materialise(store.nested(heads, refine.bitmaps(heads, ["cls", "id", "seq"]), ("cls", "id")), "covers")
    alike, members = kinds(cover, "cover")
    side = lambda c, p: alike.where(F.col("cls") == c).select(F.col("id").alias(p + "id"), F.col("cover").alias(p + "cover"))
    pairs = met(alike.select("cls", "id", F.explode("cover").alias("c")).select("cls", "id", "c.lo", "c.hi")).select("r_id", "s_id").distinct()
    hits = pairs.join(side(0, "r_"), "r_id").join(side(1, "s_"), "s_id").where(covers_hit("r_cover", "s_cover")).select("r_id", "s_id")
    return of_kinds(hits, members)


@query("m20_refine_bitmaps_w2", f"WITH {cells_sql(W2)} {PAIRS_SQL}")
def m20(spark, d):
    return join.intersect_join(*both_spans(W2, spark, d), checked=True, grouper="gap", certainty=False, order_by_density=False)


@query("m20b_refine_spans_w2", f"WITH {cells_sql(W2)} {PAIRS_SQL}")
def m20b(spark, d):
    return join.intersect_join(*both(W2, spark, d), checked=True, grouper="gap", refine_on="spans")


@query("m20b_spans_exist_w3", f"WITH {cells_sql(W3)} {PAIRS_SQL}")
def m20b_jvm(spark, d):
    """Containers that are alike are tested once."""
    heads = store.materialise(heads_of(W3.cells(spark, d), "gap256", nested=True), "heads")
    alike, members = kinds(heads, "lo", "hi", "spans")
    hits = met(alike, "spans").where(refine.spans_exist(F.col("r_spans"), F.col("s_spans"))).select("r_id", "s_id")
    return of_kinds(hits, members).distinct()


@query("m22_sql_join_w3", f"WITH {cells_sql(W3)} {PAIRS_SQL}")
def m22(spark, d):
    r, s = both(W3, spark, d)
    return sqlapi.sql_join(r, s)


@query("m26_no_duplicates_w2", "SELECT CAST(0 AS BIGINT) AS doubles")
def m26(spark, d):
    pairs = join.intersect_join(*both(W2, spark, d), checked=True)
    return pairs.groupBy("r_id", "s_id").count().agg(F.count(F.when(F.col("count") > 1, 1)).alias("doubles"))


# ---- baselines ----


@query("b02_gap_sweep_w1", " UNION ALL ".join(f"SELECT * FROM (WITH {heads_sql(SMALL['w1'], f'before > {x}')} SELECT CAST({x} AS BIGINT) AS max_gap, count(*) AS containers, CAST(sum({BYTES}) AS BIGINT) AS raw_bytes FROM heads)" for x in metrics.LIMITS))
def b02(spark, d):
    return metrics.sweep_gap(spans.coalesce(SMALL["w1"].cells(spark, d)), metrics.LIMITS)


for key in ("w2", "w3"):
    QUERIES[f"b06_size_bound_{key}"] = lambda spark, d, w=SMALL[key]: rounded(grouping.size_bound(spans.coalesce(w.cells(spark, d)), 8), "density")
    ranked = "(SELECT *, row_number() OVER (PARTITION BY cls, id ORDER BY before DESC NULLS LAST, lo) AS k FROM gapped)"
    ORACLES[f"b06_size_bound_{key}"] = f"WITH {heads_sql(SMALL[key], 'before IS NOT NULL AND k < 8', ranked)} SELECT {HEAD_OUT} FROM heads"
    falling = "(SELECT *, sum(before) OVER (PARTITION BY cls, id ORDER BY before DESC NULLS LAST, lo ROWS UNBOUNDED PRECEDING) - before AS gone, sum(hi - lo + 1) OVER (PARTITION BY cls, id) AS black, max(hi) OVER (PARTITION BY cls, id) - min(lo) OVER (PARTITION BY cls, id) + 1 AS long FROM gapped)"
    ORACLES[f"b07_error_bound_{key}"] = f"WITH {heads_sql(SMALL[key], 'before IS NOT NULL AND 2 * (long - gone - black) > long - gone', falling)} SELECT {HEAD_OUT} FROM heads"
    QUERIES[f"b07_error_bound_{key}"] = lambda spark, d, w=SMALL[key]: rounded(grouping.error_bound(spans.coalesce(w.cells(spark, d)), 0.5), "density")
    QUERIES[f"b13_equi_width_{key}"] = lambda spark, d, w=SMALL[key]: stats.equi_width(w.cells(spark, d).where("cls = 0"))
    ORACLES[f"b13_equi_width_{key}"] = f"WITH {cells_sql(SMALL[key])}, e AS (SELECT min(z) AS lo, max(z) AS hi FROM cells WHERE cls = 0) SELECT CAST(least({V - 1}, (z - lo) * {V} // (hi - lo + 1)) AS INTEGER) AS b, count(*) AS n FROM cells, e WHERE cls = 0 GROUP BY 1"

# ---- measures ----

for key, g in (("w1", "gap256"), ("w2", "gap256"), ("w3", "hull")):
    w = SMALL[key]
    QUERIES[f"a06_a07_containers_{key}"] = lambda spark, d, w=w, g=g: rounded(metrics.containers(w.cells(spark, d), heads_of(w.cells(spark, d), g)), "avg_density")
    ORACLES[f"a06_a07_containers_{key}"] = f"WITH {heads_sql(w, CUTS[g])} SELECT h.cls, n_cells, h.containers, h.objects, white, avg_density FROM (SELECT cls, count(*) AS n_cells FROM cells GROUP BY cls) c JOIN (SELECT cls, count(*) AS containers, count(DISTINCT id) AS objects, CAST(sum(n_white) AS BIGINT) AS white, round(avg(density), 9) AS avg_density FROM heads GROUP BY cls) h ON c.cls = h.cls"
    QUERIES[f"a09_est_cost_{key}"] = lambda spark, d, w=w, g=g: metrics.est_cost(heads_of(w.cells(spark, d), g), {c: stats.quantile_array(w.cells(spark, d).where(F.col("cls") == 1 - c)) for c in (0, 1)}, cost.CURVES["gaplz"])
    ORACLES[f"a09_est_cost_{key}"] = f"WITH {heads_sql(w, CUTS[g])}, {quantiles_sql()} SELECT cls, id, round(sum({cost.C_F} + {sigma_sql('heads.lo', 'heads.hi', 'heads.cls')} * ({cost.CURVES['gaplz'].sql(BYTES)})), 6) AS est_cost FROM heads GROUP BY cls, id"
    QUERIES[f"a03_storage_raw_{key}"] = lambda spark, d, w=w, g=g: metrics.storage(heads_of(w.cells(spark, d), g, nested=True), ["raw"])
    ORACLES[f"a03_storage_raw_{key}"] = f"WITH {heads_sql(w, CUTS[g])} SELECT 'raw' AS packer, CAST(sum({BYTES}) AS BIGINT) AS bytes, CAST(sum({BYTES}) AS BIGINT) AS raw_bytes, CAST(sum(ceil({BYTES} / 8192.0)) AS BIGINT) AS pages FROM heads"
    QUERIES[f"a08_selectivity_error_{key}"] = lambda spark, d, w=w, g=g: metrics.selectivity_error(w.cells(spark, d), heads_of(w.cells(spark, d), g))
    ORACLES[f"a08_selectivity_error_{key}"] = f"WITH {heads_sql(w, CUTS[g])}, {quantiles_sql()}, n AS (SELECT count(*) AS n FROM heads WHERE cls = 1), o AS (SELECT r.id, r.seq, count(s.id) AS met FROM heads r LEFT JOIN heads s ON {OVER} WHERE r.cls = 0 GROUP BY ALL) SELECT h.id, h.seq, round({sigma_sql('h.lo', 'h.hi', 'h.cls')}, 9) AS estimated, round(CAST(met AS DOUBLE) / CAST(n AS DOUBLE), 9) AS observed FROM heads h JOIN o ON h.id = o.id AND h.seq = o.seq, n WHERE h.cls = 0"
QUERIES["a03_a04_storage_packers_w1"] = lambda spark, d: metrics.ratio(metrics.storage(heads_of(SMALL["w1"].cells(spark, d), "gap2048", nested=True), ["raw", "bz2", "gaplz", "zlib"]))
QUERIES["a05_packer_time_w2"] = lambda spark, d: metrics.packer_time(heads_of(W2.cells(spark, d), "gap16384", nested=True), ["raw", "bz2", "gaplz", "zlib"])
QUERIES["a10_phases_w3"] = lambda spark, d: metrics.phases(*both(W3, spark, d), join.Config())
QUERIES["a12_pages_w2"] = lambda spark, d: metrics.pages(join.covered(*both_spans(W2, spark, d), join.Config(grouper="gap", packer="raw"), checked=True))
QUERIES["a13_speedup_w2"] = lambda spark, d: metrics.speedup(*both_spans(W2, spark, d))
QUERIES["a14_regret_w3"] = lambda spark, d: metrics.regret(*both(W3, spark, d), packer="gaplz", limits=(0, 32, 1024, None))
QUERIES["a15_calibrate_w2"] = lambda spark, d: metrics.calibration(heads_of(W2.cells(spark, d), "gap16384", nested=True))
QUERIES["a16_calibrate_cf_w2"] = lambda spark, d: metrics.calibration_cf(heads_of(W2.cells(spark, d), "gap32"))
QUERIES["x7_selectivity_by_v_w2"] = lambda spark, d: metrics.selectivity_by_v(W2.cells(spark, d), heads_of(W2.cells(spark, d), "gap256"))
ORACLES["x7_selectivity_by_v_w2"] = " UNION ALL ".join(
    f"""SELECT {v} AS v, round(avg(abs(estimated - observed)), 9) AS mean_error FROM (WITH {heads_sql(W2, CUTS['gap256'])}, {quantiles_sql(v)}, n AS (SELECT count(*) AS n FROM heads WHERE cls = 1),
        o AS (SELECT r.id, r.seq, count(s.id) AS met FROM heads r LEFT JOIN heads s ON {OVER} WHERE r.cls = 0 GROUP BY ALL)
        SELECT round({sigma_sql('h.lo', 'h.hi', 'h.cls', v)}, 9) AS estimated, round(CAST(met AS DOUBLE) / CAST(n AS DOUBLE), 9) AS observed FROM heads h JOIN o ON h.id = o.id AND h.seq = o.seq, n WHERE h.cls = 0)"""
    for v in (10, 100, 1000)
)
DECIDED = f"SELECT DISTINCT r.id AS r_id, s.id AS s_id FROM heads r JOIN heads s ON {OVER} WHERE {ANY}"
ORACLES["a12_pages_w2"] = f"""WITH {heads_sql(W2, CUTS['gap32'])}, decided AS ({DECIDED}),
    asked AS (SELECT DISTINCT s.id, s.seq, s.lo, s.hi FROM heads r JOIN heads s ON {OVER} WHERE NOT EXISTS (SELECT 1 FROM decided d WHERE d.r_id = r.id AND d.s_id = s.id))
    SELECT count(*) AS bodies, CAST(sum(ceil({BYTES} / 8192.0)) AS BIGINT) AS pages FROM asked"""
def rank_error(spark, d, found) -> DataFrame:
    """Whether each of 101 approximate quantiles lies within two hundredths of its rank."""
    rows = W2.cells(spark, d).where("cls = 0").select("z")
    n = rows.agg(F.count("*").alias("n"))
    ranks = rows.join(F.broadcast(found), F.col("z") <= F.col("q")).groupBy("i", "q").agg(F.count("*").alias("upto"), F.count_if(F.col("z") < F.col("q")).alias("below"))
    wanted = F.col("i") * F.col("n") / V
    near = (F.col("below") <= wanted + F.col("n") / 50) & (F.col("upto") >= wanted - F.col("n") / 50)
    return found.select("i").join(ranks, "i", "left").crossJoin(F.broadcast(n)).select(F.col("i").cast("int").alias("i"), F.coalesce(near, F.lit(False)).alias("near"))


NEAR = f"SELECT CAST(range AS INTEGER) AS i, TRUE AS near FROM range({V + 1})"


@query("m08_approx_quantiles_w2", NEAR)
def m08_approx(spark, d):
    return rank_error(spark, d, stats.z_quantiles(W2.cells(spark, d).where("cls = 0"), mode="approx"))



for w in (W1_9, W1_10, W1_11, W2_HI):
    QUERIES[f"a01_dataset_{w.name}"] = lambda spark, d, w=w: metrics.dataset(w.cells(spark, d), w.bits, w.dims)
    ORACLES[f"a01_dataset_{w.name}"] = f"WITH {cells_sql(w)} SELECT cls, count(*) AS n_cells, count(DISTINCT id) AS n_objects, CAST({1 << w.bits * w.dims} AS BIGINT) AS space FROM cells GROUP BY cls"


@query("m08_catalog_quantiles_w2", NEAR)
def m08_catalog(spark, d):
    """The engine's own histogram as quantiles."""
    q = stats.catalog_quantiles(W2.cells(spark, d).where("cls = 0"), "spanjoin_column_statistics")
    return rank_error(spark, d, spark.createDataFrame(list(enumerate(q)), "i int, q long"))


for label, how in {"no_certainty": {"certainty": False}, "no_density_order": {"order_by_density": False}}.items():
    QUERIES[f"b12_{label}_w2"] = lambda spark, d, how=how: join.intersect_join(*both_spans(W2, spark, d), checked=True, grouper="gap", max_gap=2048, **how)
    ORACLES[f"b12_{label}_w2"] = f"WITH {cells_sql(W2)} {PAIRS_SQL}"

# ---- experiments over the large workloads: what is exact, by gap limit ----

STEPS = (0, 256, 4096, 65536, 1 << 20, 1 << 40)


def steps_sql(w: Workload, steps: tuple[int, ...], body: str) -> str:
    return " UNION ALL ".join(f"SELECT * FROM (WITH {heads_sql(w, f'before > {x}')} {body.format(x=x)})" for x in steps)


for key, w in {"w1_9": W1_9, "w2_hi": W2_HI}.items():
    QUERIES[f"x02_storage_by_limit_{key}"] = lambda spark, d, w=w: metrics.sweep_gap(store.materialise(spans.coalesce(w.cells(spark, d)), "spans"), STEPS)
    ORACLES[f"x02_storage_by_limit_{key}"] = steps_sql(w, STEPS, f"SELECT CAST({{x}} AS BIGINT) AS max_gap, count(*) AS containers, CAST(sum({BYTES}) AS BIGINT) AS raw_bytes FROM heads")
    QUERIES[f"x03_x04_candidates_by_limit_{key}"] = lambda spark, d, w=w: metrics.sweep_candidates(store.materialise(spans.coalesce(w.cells(spark, d)), "spans"), STEPS[2:])
    ORACLES[f"x03_x04_candidates_by_limit_{key}"] = steps_sql(w, STEPS[2:], f"SELECT CAST({{x}} AS BIGINT) AS max_gap, count(*) AS candidates, count(DISTINCT (r.id, s.id)) AS pairs FROM heads r JOIN heads s ON {OVER}")


@query("x02_storage_by_packer_w1_9")
def x02_packers(spark, d):
    """Bytes of all bitmaps of S by limit and packer; ``raw`` is checked by ``x02_storage_by_limit``."""
    found, out = store.materialise(spans.coalesce(W1_9.cells(spark, d)).where("cls = 1"), "spans"), None
    for x in STEPS:
        one = metrics.storage(grouping.gap_group(found, x, nested=True), ["raw", "bz2", "gaplz", "zlib"]).withColumn("max_gap", F.lit(x).cast("bigint"))
        out = one if out is None else out.unionByName(one)
    return out


@query("x05_speedup_w1_8")
def x05(spark, d):
    """Against one raw container for each object, which takes 2 MB here, 16 MB over ``w1_9`` and 2 GB over ``w2_hi``."""
    return metrics.speedup(*both(W1_8, spark, d))


for found in (relational, activity):
    QUERIES.update(found.QUERIES)
    ORACLES.update(found.ORACLES)

