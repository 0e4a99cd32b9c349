"""The operators around the join that its users need: scans, filters, joins, aggregates, windows, sets, functions, SQL."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.udfs import bitmap_and, bitmap_of, pack_blob, unpack_blob
from ..workloads import SMALL, table, z_sql
from . import grouping
from .spans import coalesce, with_gap

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
W1, W2, W3, W4 = (SMALL[k] for k in ("w1", "w2", "w3", "w4"))


def key(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def cte(w) -> str:
    return f"""WITH cells AS MATERIALIZED ({w.sql}),
        spans AS MATERIALIZED (SELECT cls, id, min(z) AS lo, max(z) AS hi FROM (SELECT *, z - row_number() OVER (PARTITION BY cls, id ORDER BY z) AS run FROM cells) GROUP BY cls, id, run),
        gapped AS MATERIALIZED (SELECT *, lo - lag(hi) OVER (PARTITION BY cls, id ORDER BY lo) - 1 AS before FROM spans),
        sized AS MATERIALIZED (SELECT cls, id, count(*) AS n FROM cells GROUP BY cls, id),
        pairs AS (SELECT DISTINCT r.id AS r_id, s.id AS s_id FROM cells r JOIN cells s ON r.z = s.z WHERE r.cls = 0 AND s.cls = 1)"""


C2, C3, C4 = cte(W2), cte(W3), cte(W4)


def halves(w, spark, d, what=None):
    rows = w.cells(spark, d) if what is None else what(w.cells(spark, d))
    return rows.where("cls = 0").drop("cls"), rows.where("cls = 1").drop("cls")


def side(df: DataFrame, prefix: str) -> DataFrame:
    return df.select(*[F.col(c).alias(prefix + c) for c in df.columns])


def sizes(cells: DataFrame) -> DataFrame:
    return cells.groupBy("cls", "id").agg(F.count("*").alias("n"))


# ---- scans: pruned columns, pushed filters ----

SCANS = {
    "region": ("r_regionkey, r_name", None), "nation": ("n_nationkey, n_name, n_regionkey", None), "customer": ("c_custkey, c_mktsegment", "c_mktsegment = 'BUILDING'"),
    "supplier": ("s_suppkey, s_nationkey", None), "part": ("p_partkey, p_type", "p_size > 25"), "orders": ("o_orderkey, o_custkey, o_totalprice", "o_totalprice > 100000"),
    "lineitem": ("l_orderkey, l_suppkey, l_extendedprice", "l_returnflag = 'R'"), "events": ("user_id, event_type, value", "event_type = 'error'"),
    "documents": ("doc_id, lang, n_chars", "lang = 'fr'"), "embeddings": ("vec_id, label", "label < 5"), "pages": ("page_id, url", None), "benchmark": ("item_id, text", None),
    "labels": ("doc_id, quality, toxic", "quality = 1"), "conversations": ("conv_id, turn, role", "turn = 0"),
}
for _name, (_cols, _where) in SCANS.items():

    def _scan(spark, d, name=_name, cols=_cols, where=_where):
        rows = table(spark, d, name).selectExpr(*cols.split(", "), *([] if where is None or where.split()[0] in cols else [where.split()[0]]))
        return (rows.where(where) if where else rows).selectExpr(*cols.split(", "))

    QUERIES[f"scan_{_name}"] = _scan
    ORACLES[f"scan_{_name}"] = f"SELECT {_cols} FROM {_name}{f' WHERE {_where}' if _where else ''}"


@key("src_cellgrid", f"{C3} SELECT id, z FROM cells WHERE cls = 1")
def src_cellgrid(spark, d):
    from ..plans.store import shared_path
    from ..sources import cellgrid

    cellgrid.register(spark)
    path = shared_path(spark, "cellgrid")
    W3.cells(spark, d).where("cls = 1").select("id", "z").repartition("id").write.format("cellgrid").mode("append").option("path", path).save()
    return spark.read.format("cellgrid").option("path", path).load()


@key("src_csv_json_orc", f"{C3} SELECT cls, id, z FROM cells UNION ALL SELECT cls, id, z FROM cells UNION ALL SELECT cls, id, z FROM cells")
def src_formats(spark, d):
    from ..plans.store import shared_path

    cells, out = W3.cells(spark, d), None
    for kind in ("csv", "json", "orc"):
        path = shared_path(spark, kind)
        cells.write.format(kind).save(path)
        one = spark.read.schema("cls int, id long, z long").format(kind).load(path)
        out = one if out is None else out.unionByName(one)
    return out


@key("sink_partitioned", f"{C3} SELECT cls, count(*) AS n FROM cells GROUP BY cls")
def sink_partitioned(spark, d):
    from ..plans.store import shared_path

    path = shared_path(spark, "by-class")
    W3.cells(spark, d).write.partitionBy("cls").parquet(path)
    return spark.read.parquet(path).groupBy("cls").agg(F.count("*").alias("n"))


@key("sink_noop", "SELECT TRUE AS done")
def sink_noop(spark, d):
    W3.cells(spark, d).write.format("noop").mode("overwrite").save()
    return spark.range(1).select(F.lit(True).alias("done"))


# ---- projection and filters ----


@key("proj_hull", f"{C2} SELECT cls, id, min(lo) AS lo, max(hi) AS hi FROM spans GROUP BY cls, id")
def proj_hull(spark, d):
    return grouping.hull_group(coalesce(W2.cells(spark, d))).select("cls", "id", "lo", "hi")


@key("proj_density_bucket", f"{C2} SELECT cls, id, CASE WHEN dens >= 0.1 THEN 'dense' WHEN dens >= 0.01 THEN 'middling' ELSE 'sparse' END AS kind FROM (SELECT cls, id, CAST(sum(hi - lo + 1) AS DOUBLE) / CAST(max(hi) - min(lo) + 1 AS DOUBLE) AS dens FROM spans GROUP BY cls, id)")
def proj_density(spark, d):
    return grouping.hull_group(coalesce(W2.cells(spark, d))).select("cls", "id", F.when(F.col("density") >= 0.1, "dense").when(F.col("density") >= 0.01, "middling").otherwise("sparse").alias("kind"))


@key("filter_zrange", f"{C2} SELECT cls, id, lo, hi FROM spans WHERE lo <= 400000 AND hi >= 200000")
def filter_zrange(spark, d):
    return coalesce(W2.cells(spark, d)).where("lo <= 400000 and hi >= 200000")


BOX = [[64, 64, 64], [48, 48, 48]]


@key("filter_box_query", f"{cte(W1)}, box AS (SELECT {z_sql(['(64 + a)', '(64 + b)', '(64 + c)'], 8)} AS z FROM (SELECT range AS a FROM range(48)), (SELECT range AS b FROM range(48)), (SELECT range AS c FROM range(48))) SELECT DISTINCT cls, id FROM cells JOIN box USING (z)")
def filter_box(spark, d):
    """The box becomes a short list of spans, small enough to send everywhere."""
    from ..functions.curve import dyadic_spans

    box = spark.createDataFrame(dyadic_spans(*BOX, 8), "a long, b long")
    return coalesce(W1.cells(spark, d)).join(F.broadcast(box), (F.col("lo") <= F.col("b")) & (F.col("a") <= F.col("hi"))).select("cls", "id").distinct()


@key("filter_point_query", f"{C2} SELECT cls, id FROM cells WHERE z = 400000 UNION SELECT cls, id FROM cells WHERE z BETWEEN 500000 AND 500031")
def filter_point(spark, d):
    return coalesce(W2.cells(spark, d)).where("lo <= 400000 and hi >= 400000 or lo <= 500031 and hi >= 500000").select("cls", "id").distinct()


@key("filter_like_in_null", "SELECT p_partkey, p_type FROM part WHERE p_type LIKE 'E%Y' OR p_type IN ('SMALL', 'LARGE') OR p_type IS NULL")
def filter_like(spark, d):
    c = F.col("p_type")
    return table(spark, d, "part").select("p_partkey", "p_type").where(c.like("E%Y") | c.isin("SMALL", "LARGE") | c.eqNullSafe(None))


CONTAINED = f"{C4}, both_ AS (SELECT r.id AS r_id, s.id AS s_id, count(*) AS n FROM cells r JOIN cells s ON r.z = s.z WHERE r.cls = 0 AND s.cls = 1 GROUP BY ALL)"


@key("filter_containment", f"{CONTAINED} SELECT r_id, s_id, r.n = b.n AS inside FROM both_ b JOIN sized r ON r.cls = 0 AND r.id = r_id")
def filter_containment(spark, d):
    cells = W4.cells(spark, d)
    r, s = halves(W4, spark, d)
    shared = side(r, "r_").join(side(s, "s_"), F.col("r_z") == F.col("s_z")).groupBy("r_id", "s_id").agg(F.count("*").alias("n"))
    whole = sizes(cells).where("cls = 0").select(F.col("id").alias("r_id"), F.col("n").alias("m"))
    return shared.join(whole, "r_id").select("r_id", "s_id", (F.col("n") == F.col("m")).alias("inside"))


@key("filter_disjoint", f"{C3} SELECT r.id AS r_id, count(*) AS apart FROM sized r JOIN sized s ON r.cls = 0 AND s.cls = 1 LEFT JOIN pairs p ON p.r_id = r.id AND p.s_id = s.id WHERE p.r_id IS NULL GROUP BY r.id")
def filter_disjoint(spark, d):
    """How many objects of S each object of R misses: all less those it meets, so disjoint pairs are never listed."""
    r, s = halves(W3, spark, d)
    hits = pairs_of(r, s).groupBy("r_id").agg(F.count("*").alias("hits"))
    n = s.agg(F.countDistinct("id").alias("n"))
    found = r.select(F.col("id").alias("r_id")).distinct().join(hits, "r_id", "left").crossJoin(F.broadcast(n))
    return found.select("r_id", (F.col("n") - F.coalesce("hits", F.lit(0))).alias("apart")).where("apart > 0")


# ---- equi-joins ----


def pairs_of(r: DataFrame, s: DataFrame, hint: str | None = None) -> DataFrame:
    right = side(s, "s_").withColumnRenamed("s_z", "z")
    return side(r, "r_").withColumnRenamed("r_z", "z").join(right.hint(hint) if hint else right, "z").select("r_id", "s_id").distinct()


for _name, _hint in {"join_cells_hash": None, "join_cells_merge": "merge", "join_cells_shuffle_hash": "shuffle_hash"}.items():
    QUERIES[_name] = lambda spark, d, hint=_hint: pairs_of(*halves(W3, spark, d), hint)
    ORACLES[_name] = f"{C3} SELECT r_id, s_id FROM pairs"


@key("join_heads_broadcast", f"{C2} SELECT g.cls, g.id, c_nationkey FROM (SELECT DISTINCT cls, id FROM cells) g JOIN customer ON c_custkey = id")
def join_heads_broadcast(spark, d):
    heads = grouping.hull_group(coalesce(W2.cells(spark, d))).select("cls", "id")
    people = table(spark, d, "customer").select(F.col("c_custkey").alias("id"), "c_nationkey")
    return people.join(heads.hint("broadcast") if heads.limit(200_001).count() <= 200_000 else heads, "id").select("cls", "id", "c_nationkey")


@key("join_outer_counts", f"{C3} SELECT r.id AS r_id, count(s_id) AS partners FROM sized r LEFT JOIN pairs ON r_id = r.id WHERE r.cls = 0 GROUP BY r.id")
def join_outer(spark, d):
    r, s = halves(W3, spark, d)
    return r.select(F.col("id").alias("r_id")).distinct().join(pairs_of(r, s), "r_id", "left").groupBy("r_id").agg(F.count("s_id").alias("partners"))


@key("join_semi_touching", f"{C3} SELECT DISTINCT r_id FROM pairs")
def join_semi(spark, d):
    r, s = halves(W3, spark, d)
    return r.join(s.select("z"), "z", "left_semi").select(F.col("id").alias("r_id")).distinct()


@key("join_anti_isolated", f"{C3} SELECT id AS r_id FROM sized WHERE cls = 0 AND id NOT IN (SELECT r_id FROM pairs)")
def join_anti(spark, d):
    r, s = halves(W3, spark, d)
    touching = r.join(s.select("z"), "z", "left_semi").select("id").distinct()
    return r.select("id").distinct().join(touching, "id", "left_anti").withColumnRenamed("id", "r_id")


# ---- theta joins ----


def tiled(a: DataFrame, b: DataFrame) -> DataFrame:
    from ..plans.tiles import hull_candidates

    return hull_candidates(a, b)


@key("join_span_range", f"{C3} SELECT r.id AS r_id, r.lo AS r_lo, s.id AS s_id, s.lo AS s_lo FROM spans r JOIN spans s ON r.cls = 0 AND s.cls = 1 AND r.lo <= s.hi AND s.lo <= r.hi")
def join_span_range(spark, d):
    return tiled(*halves(W3, spark, d, coalesce)).select("r_id", "r_lo", "s_id", "s_lo")


@key("join_point_in_span", f"{C3} SELECT r.id AS r_id, r.z, s.id AS s_id FROM cells r JOIN spans s ON r.cls = 0 AND s.cls = 1 AND r.z BETWEEN s.lo AND s.hi")
def join_point_in_span(spark, d):
    r, s = halves(W3, spark, d)[0], halves(W3, spark, d, coalesce)[1]
    return tiled(r.select("id", F.col("z").alias("lo"), F.col("z").alias("hi")), s).select("r_id", F.col("r_lo").alias("z"), "s_id")


@key("join_self_overlap", f"{C3} SELECT DISTINCT a.id AS a_id, b.id AS b_id FROM cells a JOIN cells b ON a.z = b.z AND a.id < b.id")
def join_self(spark, d):
    found = coalesce(W3.cells(spark, d)).drop("cls")
    return tiled(found, found).where("r_id < s_id").select(F.col("r_id").alias("a_id"), F.col("s_id").alias("b_id")).distinct()


@key("join_asof_purchase", "SELECT e.user_id, e.ts, e.value, max(p.ts) AS last_purchase FROM events e LEFT JOIN events p ON p.event_type = 'purchase' AND p.user_id = e.user_id AND p.ts <= e.ts WHERE e.event_type = 'error' GROUP BY ALL")
def join_asof(spark, d):
    """One sort of both kinds together instead of a range join."""
    rows = table(spark, d, "events").where(F.col("event_type").isin("error", "purchase")).select("user_id", "ts", "value", "event_type")
    order = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    seen = rows.withColumn("last_purchase", F.max(F.when(F.col("event_type") == "purchase", F.col("ts"))).over(order))
    return seen.where("event_type = 'error'").select("user_id", "ts", "value", "last_purchase").distinct()


@key("join_interval_activity", f"{C4} SELECT r.id AS r_id, r.lo AS r_lo, s.id AS s_id, s.lo AS s_lo FROM spans r JOIN spans s ON r.cls = 0 AND s.cls = 1 AND r.lo <= s.hi AND s.lo <= r.hi")
def join_interval(spark, d):
    return tiled(*halves(W4, spark, d, coalesce)).select("r_id", "r_lo", "s_id", "s_lo")


@key("join_cross_small", "SELECT r_name, n_name FROM region, nation")
def join_cross(spark, d):
    return table(spark, d, "region").select("r_name").crossJoin(table(spark, d, "nation").select("n_name"))


# ---- aggregates ----


def overlap_sizes(spark, d, w=W3) -> DataFrame:
    r, s = halves(w, spark, d)
    return side(r, "r_").join(side(s, "s_"), F.col("r_z") == F.col("s_z")).groupBy("r_id", "s_id").agg(F.count("*").alias("shared"))


OVERLAPS = f"{C3}, o AS (SELECT r.id AS r_id, s.id AS s_id, count(*) AS shared FROM cells r JOIN cells s ON r.z = s.z WHERE r.cls = 0 AND s.cls = 1 GROUP BY ALL)"
key("agg_overlap_size", f"{OVERLAPS} SELECT * FROM o")(overlap_sizes)


@key("agg_jaccard", f"{OVERLAPS} SELECT r_id, s_id, round(CAST(shared AS DOUBLE) / CAST(r.n + s.n - shared AS DOUBLE), 9) AS jaccard FROM o JOIN sized r ON r.cls = 0 AND r.id = r_id JOIN sized s ON s.cls = 1 AND s.id = s_id")
def agg_jaccard(spark, d):
    n = sizes(W3.cells(spark, d))
    r, s = n.where("cls = 0").select(F.col("id").alias("r_id"), F.col("n").alias("a")), n.where("cls = 1").select(F.col("id").alias("s_id"), F.col("n").alias("b"))
    return overlap_sizes(spark, d).join(r, "r_id").join(s, "s_id").select("r_id", "s_id", F.round(F.col("shared") / (F.col("a") + F.col("b") - F.col("shared")), 9).alias("jaccard"))


key("agg_object_size", f"{C2} SELECT cls, id, n FROM sized")(lambda spark, d: sizes(W2.cells(spark, d)))
key("agg_count_distinct", f"{C2} SELECT cls, count(DISTINCT id) AS ids, count(DISTINCT z) AS zs FROM cells GROUP BY cls")(lambda spark, d: W2.cells(spark, d).groupBy("cls").agg(F.countDistinct("id").alias("ids"), F.countDistinct("z").alias("zs")))
key("agg_approx_distinct")(lambda spark, d: W2.cells(spark, d).groupBy("cls").agg(F.approx_count_distinct("z").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("z")).alias("sketched")))

FACTS = "(SELECT o_orderkey, c_mktsegment AS segment, o_orderpriority AS priority, CAST(year(o_orderdate) AS INTEGER) AS year FROM orders JOIN customer ON o_custkey = c_custkey)"


def facts(spark, d) -> DataFrame:
    people = table(spark, d, "customer").select("c_custkey", F.col("c_mktsegment").alias("segment"))
    return table(spark, d, "orders").join(people, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "segment", F.col("o_orderpriority").alias("priority"), F.year("o_orderdate").alias("year"))


key("agg_rollup", f"SELECT segment, priority, count(*) AS n, CAST(grouping_id(segment, priority) AS BIGINT) AS g FROM {FACTS} GROUP BY ROLLUP (segment, priority)")(lambda spark, d: facts(spark, d).rollup("segment", "priority").agg(F.count("*").alias("n"), F.grouping_id().alias("g")))
key("agg_cube", f"SELECT segment, year, count(*) AS n FROM {FACTS} GROUP BY CUBE (segment, year)")(lambda spark, d: facts(spark, d).cube("segment", "year").agg(F.count("*").alias("n")))


@key("agg_grouping_sets", f"SELECT segment, priority, year, count(*) AS n FROM {FACTS} GROUP BY GROUPING SETS ((segment), (priority, year), ())")
def agg_grouping_sets(spark, d):
    facts(spark, d).createOrReplaceTempView("facts_sets")
    return spark.sql("SELECT segment, priority, year, count(*) AS n FROM facts_sets GROUP BY GROUPING SETS ((segment), (priority, year), ())")


@key("agg_collect_cover", f"{C3} SELECT cls, id, string_agg(lo || '-' || hi, ',' ORDER BY lo) AS cover FROM spans GROUP BY cls, id")
def agg_collect(spark, d):
    found = coalesce(W3.cells(spark, d)).groupBy("cls", "id").agg(F.array_sort(F.collect_list(F.struct("lo", "hi"))).alias("c"))
    return found.select("cls", "id", F.array_join(F.transform("c", lambda x: F.concat_ws("-", x["lo"].cast("string"), x["hi"].cast("string"))), ",").alias("cover"))


@key("agg_bool_or", f"{C2} SELECT cls, id, bool_or(hi > lo) AS any_long, bool_and(hi > lo) AS all_long FROM spans GROUP BY cls, id")
def agg_bool(spark, d):
    return coalesce(W2.cells(spark, d)).groupBy("cls", "id").agg(F.bool_or(F.col("hi") > F.col("lo")).alias("any_long"), F.bool_and(F.col("hi") > F.col("lo")).alias("all_long"))


@key("agg_min_max_by", f"{C2} SELECT cls, id, arg_max(lo, (hi - lo) * 1000000000 - lo) AS longest, arg_min(lo, (hi - lo) * 1000000000 + lo) AS shortest FROM spans GROUP BY cls, id")
def agg_by(spark, d):
    length = (F.col("hi") - F.col("lo")) * 1000000000
    return coalesce(W2.cells(spark, d)).groupBy("cls", "id").agg(F.max_by("lo", length - F.col("lo")).alias("longest"), F.min_by("lo", length + F.col("lo")).alias("shortest"))


@key("agg_filter_clause", f"{C2} SELECT cls, count(*) FILTER (WHERE hi = lo) AS singles, CAST(sum(hi - lo + 1) FILTER (WHERE hi > lo) AS BIGINT) AS long_cells FROM spans GROUP BY cls")
def agg_filter(spark, d):
    coalesce(W2.cells(spark, d)).createOrReplaceTempView("spans_filtered")
    return spark.sql("SELECT cls, count(*) FILTER (WHERE hi = lo) AS singles, sum(hi - lo + 1) FILTER (WHERE hi > lo) AS long_cells FROM spans_filtered GROUP BY cls")


SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]


@key("agg_pivot", f"SELECT year, {', '.join(f'''count(*) FILTER (WHERE segment = '{s}') AS {s.lower()}''' for s in SEGMENTS)} FROM {FACTS} GROUP BY year")
def agg_pivot(spark, d):
    wide = facts(spark, d).groupBy("year").pivot("segment", SEGMENTS).agg(F.count("o_orderkey"))
    return wide.select("year", *[F.coalesce(F.col(s), F.lit(0)).alias(s.lower()) for s in SEGMENTS])


@key("agg_sort_based", "SELECT o_custkey, max(o_orderpriority) AS last, min(o_orderpriority) AS first FROM orders GROUP BY o_custkey")
def agg_sort_based(spark, d):
    """Strings have no fixed-width state, so this is a sort aggregate."""
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.max("o_orderpriority").alias("last"), F.min("o_orderpriority").alias("first"))


# ---- windows ----

key("win_islands", f"{C3} SELECT cls, id, lo, hi FROM spans")(lambda spark, d: coalesce(W3.cells(spark, d)))
key("win_gaps", f"{C3} SELECT cls, id, lo, before FROM gapped")(lambda spark, d: with_gap(coalesce(W3.cells(spark, d))).select("cls", "id", "lo", "before"))


@key("win_rank_dense_ntile", f"{C2} SELECT cls, id, CAST(rank() OVER w AS INTEGER) AS rnk, CAST(dense_rank() OVER w AS INTEGER) AS dense, CAST(ntile(4) OVER (PARTITION BY cls ORDER BY n, id) AS INTEGER) AS quarter FROM sized WINDOW w AS (PARTITION BY cls ORDER BY n)")
def win_rank(spark, d):
    w, u = Window.partitionBy("cls").orderBy("n"), Window.partitionBy("cls").orderBy("n", "id")
    return sizes(W2.cells(spark, d)).select("cls", "id", F.rank().over(w).alias("rnk"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(u).alias("quarter"))


@key("win_percent_cume", f"{C2} SELECT cls, id, round(percent_rank() OVER w, 9) AS pct, round(cume_dist() OVER w, 9) AS cume FROM sized WINDOW w AS (PARTITION BY cls ORDER BY n)")
def win_percent(spark, d):
    w = Window.partitionBy("cls").orderBy("n")
    return sizes(W2.cells(spark, d)).select("cls", "id", F.round(F.percent_rank().over(w), 9).alias("pct"), F.round(F.cume_dist().over(w), 9).alias("cume"))


@key("win_running_union", f"{C2} SELECT cls, id, lo, max(hi) OVER (PARTITION BY cls, id ORDER BY lo ROWS UNBOUNDED PRECEDING) AS reach FROM spans")
def win_running(spark, d):
    return coalesce(W2.cells(spark, d)).select("cls", "id", "lo", F.max("hi").over(Window.partitionBy("cls", "id").orderBy("lo").rowsBetween(Window.unboundedPreceding, 0)).alias("reach"))


@key("win_rows_frame", f"{C2} SELECT cls, id, lo, CAST(sum(hi - lo + 1) OVER (PARTITION BY cls, id ORDER BY lo ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS near FROM spans")
def win_rows(spark, d):
    return coalesce(W2.cells(spark, d)).select("cls", "id", "lo", F.sum(F.col("hi") - F.col("lo") + 1).over(Window.partitionBy("cls", "id").orderBy("lo").rowsBetween(-2, 0)).alias("near"))


@key("win_range_frame", "SELECT user_id, s, count(*) OVER (PARTITION BY user_id ORDER BY s RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS hour FROM (SELECT user_id, epoch_us(ts) // 1000000 - 1704067200 AS s FROM events)")
def win_range(spark, d):
    rows = table(spark, d, "events").select("user_id", F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ'2024-01-01', ts)").alias("s"))
    return rows.select("user_id", "s", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)).alias("hour"))


@key("win_first_last_nth", f"{C2} SELECT DISTINCT cls, id, first_value(lo) OVER w AS first, last_value(lo) OVER w AS last, nth_value(lo, 2) OVER w AS second FROM spans WINDOW w AS (PARTITION BY cls, id ORDER BY lo ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_nth(spark, d):
    w = Window.partitionBy("cls", "id").orderBy("lo").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return coalesce(W2.cells(spark, d)).select("cls", "id", F.first("lo").over(w).alias("first"), F.last("lo").over(w).alias("last"), F.nth_value("lo", 2).over(w).alias("second")).distinct()


# ---- order and limits ----

key("sort_heads", f"{C2} SELECT cls, id, lo, hi FROM spans ORDER BY lo, hi, cls, id")(lambda spark, d: coalesce(W2.cells(spark, d)).orderBy("lo", "hi", "cls", "id"))
key("topk_overlap", f"{OVERLAPS} SELECT * FROM o ORDER BY shared DESC, r_id, s_id LIMIT 20")(lambda spark, d: overlap_sizes(spark, d).orderBy(F.desc("shared"), "r_id", "s_id").limit(20))
key("limit_offset", f"{C2} SELECT * FROM sized ORDER BY n DESC, cls, id LIMIT 10 OFFSET 5")(lambda spark, d: sizes(W2.cells(spark, d)).orderBy(F.desc("n"), "cls", "id").offset(5).limit(10))


@key("topk_per_object", f"{C2} SELECT cls, id, lo, hi FROM (SELECT *, row_number() OVER (PARTITION BY cls, id ORDER BY hi - lo DESC, lo) AS k FROM spans) WHERE k <= 3")
def topk_per_object(spark, d):
    k = F.row_number().over(Window.partitionBy("cls", "id").orderBy(F.desc(F.col("hi") - F.col("lo")), "lo"))
    return coalesce(W2.cells(spark, d)).withColumn("k", k).where("k <= 3").drop("k")


# ---- sets ----

for _name, (_op, _sql) in {"set_union": ("union", "UNION"), "set_intersect": ("intersect", "INTERSECT"), "set_except": ("subtract", "EXCEPT"), "set_union_all": ("unionAll", "UNION ALL"), "set_intersect_all": ("intersectAll", "INTERSECT ALL"), "set_except_all": ("exceptAll", "EXCEPT ALL")}.items():

    def _sets(spark, d, op=_op):
        r, s = (x.select("z") for x in halves(W3, spark, d))
        out = getattr(r, op)(s)
        return out.distinct() if op == "union" else out

    QUERIES[_name] = _sets
    ORACLES[_name] = f"{C3} SELECT z FROM cells WHERE cls = 0 {_sql} SELECT z FROM cells WHERE cls = 1"

# ---- functions ----


@key("fn_bits", "SELECT o_orderkey, o_orderkey << 3 AS up, o_orderkey >> 2 AS down, o_orderkey & 255 AS low, xor(o_orderkey, o_custkey) AS mixed, CAST(bit_count(o_orderkey) AS INTEGER) AS ones FROM orders")
def fn_bits(spark, d):
    o, c = F.col("o_orderkey"), F.col("o_custkey")
    return table(spark, d, "orders").select("o_orderkey", F.shiftleft(o, 3).alias("up"), F.shiftright(o, 2).alias("down"), o.bitwiseAND(255).alias("low"), o.bitwiseXOR(c).alias("mixed"), F.bit_count(o).alias("ones"))


@key("fn_string", "SELECT page_id, substr(md5(url), 1, 6) AS h, upper(substr(url, 1, 5)) AS up, length(url) AS n, replace(url, '/', '|') AS bars FROM pages")
def fn_string(spark, d):
    return table(spark, d, "pages").select("page_id", F.substring(F.md5("url"), 1, 6).alias("h"), F.upper(F.substring("url", 1, 5)).alias("up"), F.length("url").cast("long").alias("n"), F.replace("url", F.lit("/"), F.lit("|")).alias("bars"))


@key("fn_date", "SELECT o_orderkey, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS day, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(year(o_orderdate) AS INTEGER) AS y FROM orders")
def fn_date(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("long").alias("day"), F.trunc(F.col("o_orderdate").cast("date"), "month").alias("month"), F.year("o_orderdate").alias("y"))


@key("fn_math", "SELECT o_orderkey, CAST(floor(o_totalprice / 7) AS BIGINT) AS f, CAST(length(bin(CAST(floor(o_totalprice) AS BIGINT))) - 1 AS INTEGER) AS log2, round(sqrt(o_totalprice), 6) AS r FROM orders")
def fn_math(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.floor(F.col("o_totalprice") / 7).alias("f"), (F.length(F.bin(F.floor("o_totalprice"))) - 1).alias("log2"), F.round(F.sqrt("o_totalprice"), 6).alias("r"))


@key("fn_array", "SELECT vec_id, CAST(embedding[1] AS DOUBLE) AS first, len(embedding) AS n, list_contains(embedding, embedding[3]) AS has FROM embeddings")
def fn_array(spark, d):
    e = F.col("embedding")
    return table(spark, d, "embeddings").select("vec_id", e[0].cast("double").alias("first"), F.size(e).cast("long").alias("n"), F.array_contains(e, e[2]).alias("has"))


@key("fn_hof", f"{C3} SELECT cls, id, CAST(sum(hi - lo + 1) AS BIGINT) AS cells, count(*) FILTER (WHERE hi > lo) AS long_, bool_or(hi - lo > 2) AS has FROM spans GROUP BY cls, id")
def fn_hof(spark, d):
    s = F.col("s")
    nested = coalesce(W3.cells(spark, d)).groupBy("cls", "id").agg(F.collect_list(F.struct("lo", "hi")).alias("s"))
    return nested.select("cls", "id", F.aggregate(F.transform(s, lambda x: x["hi"] - x["lo"] + 1), F.lit(0).cast("long"), lambda a, x: a + x).alias("cells"), F.size(F.filter(s, lambda x: x["hi"] > x["lo"])).cast("long").alias("long_"), F.exists(s, lambda x: x["hi"] - x["lo"] > 2).alias("has"))


@key("fn_map", f"{C2} SELECT cls, count(*) AS n, CAST(sum(n) AS BIGINT) AS total FROM sized GROUP BY cls")
def fn_map(spark, d):
    m = sizes(W2.cells(spark, d)).groupBy("cls").agg(F.map_from_entries(F.collect_list(F.struct("id", "n"))).alias("m"))
    return m.select("cls", F.size("m").cast("long").alias("n"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@key("fn_json", "SELECT event_type, count(*) AS n, count(DISTINCT props) AS kinds, count(json_extract_string(props, '$.k')) AS k FROM events GROUP BY event_type")
def fn_json(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.countDistinct("props").alias("kinds"), F.count(F.get_json_object("props", "$.k")).alias("k"))


@key("fn_struct", f"{C3} SELECT cls, id, min(lo) AS lo, max(hi) AS hi FROM spans GROUP BY cls, id")
def fn_struct(spark, d):
    s = coalesce(W3.cells(spark, d)).groupBy("cls", "id").agg(F.named_struct(F.lit("lo"), F.min("lo"), F.lit("hi"), F.max("hi")).alias("hull"))
    return s.select("cls", "id", "hull.lo", "hull.hi")


@key("fn_decimal_interval", "SELECT o_orderkey, CAST(CAST(o_totalprice AS DECIMAL(15, 2)) * 100 AS BIGINT) AS cents, CAST(CAST(o_orderdate AS DATE) + INTERVAL 30 DAY AS DATE) AS due FROM orders")
def fn_decimal(spark, d):
    return table(spark, d, "orders").select("o_orderkey", (F.col("o_totalprice").cast("decimal(15,2)") * 100).cast("long").alias("cents"), (F.col("o_orderdate").cast("date") + F.expr("INTERVAL '30' DAY")).cast("date").alias("due"))


# ---- SQL ----


def views(spark, d, w=W3) -> None:
    w.cells(spark, d).createOrReplaceTempView("v_cells")
    coalesce(w.cells(spark, d)).createOrReplaceTempView("v_spans")


SQLS = {
    "sql_exists": ("SELECT DISTINCT id FROM {c} r WHERE cls = 0 AND EXISTS (SELECT 1 FROM {c} s WHERE s.cls = 1 AND s.z = r.z)",) * 2,
    "sql_scalar_subquery": ("SELECT cls, id, count(*) AS n FROM {c} GROUP BY cls, id HAVING count(*) > (SELECT count(*) / count(DISTINCT cls, id) FROM {c})", "SELECT cls, id, n FROM sized WHERE n > (SELECT avg(n) FROM sized)"),
    "sql_lateral": ("SELECT cls, id, x FROM {s}, LATERAL explode(sequence(lo, hi)) AS t(x)", "SELECT cls, id, unnest(range(lo, hi + 1)) AS x FROM {s}"),
    "sql_cte": ("WITH big AS (SELECT cls, id, count(*) AS n FROM {s} GROUP BY cls, id) SELECT cls, max(n) AS most FROM big GROUP BY cls", "SELECT cls, max(n) AS most FROM (SELECT cls, id, count(*) AS n FROM {s} GROUP BY cls, id) GROUP BY cls"),
}
for _name, (_spark, _duck) in SQLS.items():

    def _sql(spark, d, text=_spark, w=W2 if _name == "sql_scalar_subquery" else W3):
        views(spark, d, w)
        return spark.sql(text.format(c="v_cells", s="v_spans"))

    QUERIES[_name] = _sql
    ORACLES[_name] = f"{C2 if _name == 'sql_scalar_subquery' else C3} {_duck.format(c='cells', s='spans')}"


@key("sql_recursive_cte", f"WITH RECURSIVE h AS MATERIALIZED (SELECT o_orderkey, CAST(floor(o_totalprice) AS BIGINT) AS len FROM orders), t(o_orderkey, len, k, w) AS (SELECT o_orderkey, len, 0, CAST(1 AS BIGINT) FROM h UNION ALL SELECT o_orderkey, len, k + 1, w * 16 FROM t WHERE w < len) SELECT o_orderkey, max(k) AS k, max(w) AS w FROM t GROUP BY o_orderkey")
def sql_recursive(spark, d):
    """The least tile width, a power of 16, that holds each order's price as a hull's length; orders climb the ladder of widths by recursion."""
    table(spark, d, "orders").createOrReplaceTempView("v_orders")
    # one row for each length, not for each order, climbs
    return spark.sql("""
        WITH RECURSIVE h AS (SELECT o_orderkey, CAST(floor(o_totalprice) AS BIGINT) AS len FROM v_orders),
            ends AS (SELECT max(len) AS most FROM h),
            t(k, w, most) AS (SELECT 0, CAST(1 AS BIGINT), most FROM ends UNION ALL SELECT k + 1, w * 16, most FROM t WHERE w < most),
            steps AS (SELECT k, w, coalesce(lag(w) OVER (ORDER BY k), CAST(-9223372036854775807 AS BIGINT)) AS below FROM t)
        SELECT o_orderkey, k, w FROM h JOIN steps ON len <= w AND (len > below OR k = 0)""")


# ---- user functions ----


def covers(spark, d) -> DataFrame:
    return grouping.gap_group(coalesce(W3.cells(spark, d)), 256, nested=True)


HEADS256 = f"{C3}, n AS (SELECT *, sum(CASE WHEN before > 256 THEN 1 ELSE 0 END) OVER (PARTITION BY cls, id ORDER BY lo) AS seq FROM gapped), h AS (SELECT cls, id, CAST(seq AS INTEGER) AS seq, min(lo) AS lo, max(hi) AS hi, CAST(sum(hi - lo + 1) AS BIGINT) AS black FROM n GROUP BY cls, id, seq)"


@key("udf_bitmap", f"{HEADS256} SELECT cls, id, seq, hi // 8 - lo // 8 + 1 AS n, black FROM h")
def udf_bitmap(spark, d):
    blob = bitmap_of("spans")
    rows = covers(spark, d).select("cls", "id", "seq", blob.alias("b"))
    ones = F.aggregate(F.sequence(F.lit(1), F.octet_length("b")), F.lit(0).cast("long"), lambda a, i: a + F.bit_count(F.conv(F.hex(F.substring("b", i, F.lit(1))), 16, 10).cast("long")))
    return rows.select("cls", "id", "seq", F.octet_length("b").cast("long").alias("n"), ones.alias("black"))


@key("udf_pack", f"{HEADS256} SELECT cls, id, seq, TRUE AS same FROM h")
def udf_pack(spark, d):
    rows = covers(spark, d).select("cls", "id", "seq", bitmap_of("spans").alias("b"))
    back = unpack_blob(F.lit("gaplz"), F.octet_length("b").cast("long"), pack_blob(F.lit("gaplz"), "b"))
    return rows.select("cls", "id", "seq", (back == F.col("b")).alias("same"))


@key("udf_bitmap_and", f"{C3} SELECT r_id, s_id FROM pairs")
def udf_bitmap_and(spark, d):
    rows = covers(spark, d).select("cls", "id", "lo", "hi", bitmap_of("spans").alias("b"))
    r, s = rows.where("cls = 0").drop("cls"), rows.where("cls = 1").drop("cls")
    return tiled(r, s).where(bitmap_and("r_lo", "r_b", "s_lo", "s_b")).select("r_id", "s_id").distinct()


@key("udaf_union_bitmap", f"{C3} SELECT cls, z // 4096 AS block, count(DISTINCT z) AS ones FROM cells GROUP BY ALL")
def udaf_union_bitmap(spark, d):
    """Cells that any object of a class holds, by blocks of the curve, as the union of bitmaps in a grouped aggregate."""

    @F.arrow_udf("long")
    def union_ones(z: pa.Array) -> int:
        return len(np.unique(z.to_numpy()))

    return W3.cells(spark, d).groupBy("cls", F.expr("z div 4096").alias("block")).agg(union_ones("z").alias("ones"))


@key("udaf_decompose", f"{HEADS256} SELECT cls, id, count(*) AS containers FROM h GROUP BY cls, id")
def udaf_decompose(spark, d):

    @F.arrow_udf("long")
    def containers(spans: pa.Array) -> pa.Array:
        out = []
        for x in spans:
            lo, hi = np.sort(x.values.field("lo").to_numpy()), np.sort(x.values.field("hi").to_numpy())
            out.append(int((lo[1:] - hi[:-1] - 1 > 256).sum()) + 1)
        return pa.array(out, pa.int64())

    return coalesce(W3.cells(spark, d)).groupBy("cls", "id").agg(F.collect_list(F.struct("lo", "hi")).alias("s")).select("cls", "id", containers("s").alias("containers"))


@key("udtf_explode_cover", f"{C3} SELECT cls, id, z FROM cells")
def udtf_explode(spark, d):
    @F.udtf(returnType="z: bigint")
    class Cells:
        def eval(self, lo: int, hi: int):
            for z in range(lo, hi + 1):
                yield (z,)

    spark.udtf.register("span_cells", Cells)
    views(spark, d)
    return spark.sql("SELECT cls, id, t.z FROM v_spans, LATERAL span_cells(lo, hi) t")


@key("udtf_box_spans", f"SELECT c_custkey, CAST(min(z) AS BIGINT) AS lo, max(z) AS hi FROM (SELECT c_custkey, z, z - row_number() OVER (PARTITION BY c_custkey ORDER BY z) AS run FROM (SELECT c_custkey, {z_sql(['(x + a)', '(y + b)'], 10)} AS z FROM (SELECT c_custkey, c_custkey % 1000 AS x, CAST(floor(abs(c_acctbal)) AS BIGINT) % 1000 AS y, 1 + c_custkey % 7 AS n, 1 + c_custkey % 5 AS m FROM customer), (SELECT range AS a FROM range(7)), (SELECT range AS b FROM range(5)) WHERE a < n AND b < m)) GROUP BY c_custkey, run")
def udtf_box(spark, d):
    """The spans of a box for each customer, by dyadic subdivision."""
    @F.udtf(returnType="lo: bigint, hi: bigint")
    class BoxSpans:
        def eval(self, x: int, y: int, a: int, b: int, bits: int):
            from spanjoin.functions.curve import dyadic_spans

            yield from dyadic_spans([x, y], [a, b], bits)

    spark.udtf.register("box_spans", BoxSpans)
    # one file of theirs may be one task
    table(spark, d, "customer").repartition("c_custkey").createOrReplaceTempView("v_customer")
    return spark.sql("""
        SELECT c_custkey, t.lo, t.hi FROM v_customer,
            LATERAL box_spans(c_custkey % 1000, CAST(floor(abs(c_acctbal)) AS BIGINT) % 1000, 1 + c_custkey % 7, 1 + c_custkey % 5, 10) t""")


@key("group_map_decompose", f"{HEADS256} SELECT cls, id, seq, lo, hi FROM h")
def group_map(spark, d):
    cuts = lambda lo, hi, *key: [i for i in range(len(lo) - 1) if lo[i + 1] - hi[i] - 1 > 256]
    return grouping.cut_group(coalesce(W3.cells(spark, d)), cuts).select("cls", "id", "seq", "lo", "hi")


@key("cogroup_refine", f"{C4} SELECT r.id, count(*) AS shared FROM cells r JOIN cells s ON r.id = s.id AND r.z = s.z WHERE r.cls = 0 AND s.cls = 1 GROUP BY r.id")
def cogroup(spark, d):
    """Each user's errors against their own purchases."""
    def shared(a: pa.Table, b: pa.Table) -> pa.Table:
        both = np.intersect1d(a.column("z").to_numpy(), b.column("z").to_numpy())
        ids = a.column("id").to_pylist()[:1] if len(both) else []
        return pa.table({"id": pa.array(ids, pa.int64()), "shared": pa.array([len(both)] * len(ids), pa.int64())})

    r, s = halves(W4, spark, d)
    return r.groupBy("id").cogroup(s.groupBy("id")).applyInArrow(shared, "id long, shared long")
