"""Relational operators around the methods, one small query each, with its DuckDB oracle."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sparkcover.functions import measures
from sparkcover.functions.sql import register
from sparkcover.operators import encode
from sparkcover.operators.row_best import contained
from sparkcover.runtime import materialize, table
from sparkcover.sources import formats

QUERIES, ORACLES = {}, {}


def op(name: str, oracle: str | None = None):
    def put(f):
        QUERIES[f"op_{name}"] = f
        if oracle is not None:
            ORACLES[f"op_{name}"] = oracle
        return f

    return put


def N():
    return F.count(F.lit(1)).alias("n")

# -- sources and sinks -----------------------------------------------------------------------------


@op("scan_prune", "SELECT l_returnflag, l_quantity, l_discount FROM lineitem WHERE l_shipdate >= TIMESTAMP '2001-01-01'")
def scan_prune(s, d):
    return table(s, d, "lineitem").where(F.col("l_shipdate") >= F.lit("2001-01-01").cast("timestamp_ntz")).select("l_returnflag", "l_quantity", "l_discount")


SAMPLE = "SELECT o_orderstatus, o_orderpriority, o_totalprice FROM orders"
AGG = "SELECT o_orderstatus, o_orderpriority, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY ALL"


def _roundtrip(kind: str) -> None:
    @op(f"roundtrip_{kind}", AGG)
    def run(s, d):
        df = formats.roundtrip(table(s, d, "orders").select("o_orderstatus", "o_orderpriority", "o_totalprice"), kind)
        return df.groupBy("o_orderstatus", "o_orderpriority").agg(N(), F.round(F.sum("o_totalprice"), 2).alias("total"))


for _kind in ("csv", "json", "orc", "parquet"):
    _roundtrip(_kind)


@op("roundtrip_libsvm", "SELECT concat(o_orderpriority, ' & ', o_orderstatus) AS items, CAST(o_orderkey % 2 AS INT) AS label, count(*) AS n FROM orders GROUP BY ALL")
def roundtrip_libsvm(s, d):
    tx = encode.itemize(table(s, d, "orders").withColumn("label", F.col("o_orderkey") % 2), ["o_orderpriority", "o_orderstatus"])
    names = sorted(r[0] for r in encode.dictionary(tx, 2).select("item").collect())
    path = formats.scratch_path(s, "libsvm")
    formats.to_libsvm(tx, names).write.text(path)
    return formats.from_libsvm(s.read.text(path), names).groupBy(F.array_join(F.array_sort("items"), " & ").alias("items"), "label").agg(N())


@op("partitioned_write", "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderkey % 5 = 3 GROUP BY 1")
def partitioned_write(s, d):
    path = formats.write_partitioned(table(s, d, "orders").select("o_orderstatus", (F.col("o_orderkey") % 5).alias("fold")), "fold")
    return s.read.parquet(path).where("fold = 3").groupBy("o_orderstatus").agg(N())


# -- projection and filters ------------------------------------------------------------------------


@op("project_exprs", "SELECT l_orderkey, CAST(floor(l_extendedprice * (1 - l_discount)) AS BIGINT) AS net, CASE WHEN l_quantity > 30 THEN 'big' ELSE 'small' END AS size, CAST(l_quantity AS INT) AS q FROM lineitem WHERE l_orderkey < 500")
def project_exprs(s, d):
    return table(s, d, "lineitem").where("l_orderkey < 500").selectExpr("l_orderkey", "CAST(floor(l_extendedprice * (1 - l_discount)) AS BIGINT) AS net", "CASE WHEN l_quantity > 30 THEN 'big' ELSE 'small' END AS size", "CAST(l_quantity AS INT) AS q")


@op("project_exprs_whole", "SELECT l_orderkey, CAST(floor(l_extendedprice * (1 - l_discount)) AS BIGINT) AS net, CASE WHEN l_quantity > 30 THEN 'big' ELSE 'small' END AS size, CAST(l_quantity AS INT) AS q FROM lineitem")
def project_exprs_whole(s, d):
    return table(s, d, "lineitem").selectExpr("l_orderkey", "CAST(floor(l_extendedprice * (1 - l_discount)) AS BIGINT) AS net", "CASE WHEN l_quantity > 30 THEN 'big' ELSE 'small' END AS size", "CAST(l_quantity AS INT) AS q")


@op("filter_predicates", "SELECT count(*) AS n FROM part WHERE p_type IN ('PROMO', 'SMALL') AND p_size BETWEEN 5 AND 30 AND p_name LIKE '%ring%' AND p_brand IS NOT NULL AND NOT (p_type IS NOT DISTINCT FROM NULL)")
def filter_predicates(s, d):
    p = table(s, d, "part")
    return p.where(F.col("p_type").isin("PROMO", "SMALL") & F.col("p_size").between(5, 30) & F.col("p_name").like("%ring%") & F.col("p_brand").isNotNull() & ~F.col("p_type").eqNullSafe(F.lit(None).cast("string"))).agg(N())


BASKET = "(SELECT l_orderkey AS k, list(DISTINCT p_type) AS items FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1)"


def _basket(s, d) -> DataFrame:
    return table(s, d, "lineitem").join(table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy(F.col("l_orderkey").alias("k")).agg(F.collect_set("p_type").alias("items"))


@op("covers_all", f"SELECT count(*) AS n FROM {BASKET} WHERE list_has_all(items, ['PROMO', 'SMALL'])")
def covers_all(s, d):
    return _basket(s, d).where(F.forall(F.array(F.lit("PROMO"), F.lit("SMALL")), lambda x: F.array_contains("items", x))).agg(N())


@op("covers_any", f"SELECT count(*) AS n FROM {BASKET} WHERE list_has_any(items, ['PROMO', 'SMALL'])")
def covers_any(s, d):
    return _basket(s, d).where(F.arrays_overlap("items", F.array(F.lit("PROMO"), F.lit("SMALL")))).agg(N())


@op("covers_none", f"SELECT count(*) AS n FROM {BASKET} WHERE NOT list_has_any(items, ['PROMO', 'SMALL'])")
def covers_none(s, d):
    return _basket(s, d).where(~F.exists("items", lambda x: x.isin("PROMO", "SMALL"))).agg(N())


# -- joins -------------------------------------------------------------------------------------------
#: Rows of a side that may be broadcast; a larger one is left to the planner.
SMALL_SIDE = 1_000_000


def small(df: DataFrame, limit: int = SMALL_SIDE) -> DataFrame:
    """A broadcast hint, behind a check of the number of rows."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


@op("join_inner_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_inner_broadcast(s, d):
    return table(s, d, "customer").join(small(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(N())


@op("join_sort_merge", "SELECT o_orderstatus, count(*) AS n, round(sum(l_quantity), 2) AS q FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_sort_merge(s, d):
    return table(s, d, "orders").hint("merge").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(N(), F.round(F.sum("l_quantity"), 2).alias("q"))


@op("join_shuffle_hash", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def join_shuffle_hash(s, d):
    return table(s, d, "orders").join(table(s, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(N())


def _outer(how: str, word: str) -> None:
    @op(f"join_{how}", f"SELECT d.doc_id IS NULL AS no_doc, l.doc_id IS NULL AS no_label, count(*) AS n FROM (SELECT doc_id FROM documents WHERE doc_id % 3 <> 0) d {word} JOIN (SELECT doc_id FROM labels WHERE doc_id % 2 = 0) l ON d.doc_id = l.doc_id GROUP BY ALL")
    def run(s, d):
        a = table(s, d, "documents").where("doc_id % 3 <> 0").select(F.col("doc_id").alias("a"))
        b = table(s, d, "labels").where("doc_id % 2 = 0").select(F.col("doc_id").alias("b"))
        return a.join(b, F.col("a") == F.col("b"), how).groupBy(F.col("a").isNull().alias("no_doc"), F.col("b").isNull().alias("no_label")).agg(N())


def _outer_whole(how: str, word: str) -> None:
    """Lines shipped in the year of their order: by nature some orders have none, and some lines are shipped in another year."""

    @op(f"join_{how}_whole", f"SELECT o.k IS NULL AS no_order, l.k IS NULL AS no_line, count(*) AS n FROM (SELECT o_orderkey AS k, year(o_orderdate) AS y FROM orders) o {word} JOIN (SELECT l_orderkey AS k, year(l_shipdate) AS y FROM lineitem) l ON o.k = l.k AND o.y = l.y GROUP BY ALL")
    def run(s, d):
        a = table(s, d, "orders").select(F.col("o_orderkey").alias("a"), F.year("o_orderdate").alias("ay"))
        b = table(s, d, "lineitem").select(F.col("l_orderkey").alias("b"), F.year("l_shipdate").alias("by"))
        return a.join(b, (F.col("a") == F.col("b")) & (F.col("ay") == F.col("by")), how).groupBy(F.col("a").isNull().alias("no_order"), F.col("b").isNull().alias("no_line")).agg(N())


for _how, _word in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    _outer(_how, _word)
    _outer_whole(_how, _word)


@op("join_semi", "SELECT count(*) AS n FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_semi(s, d):
    return table(s, d, "orders").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").agg(N())


@op("join_anti", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(s, d):
    return table(s, d, "orders").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


@op("join_cross", "SELECT r_name, n_name FROM region, nation")
def join_cross(s, d):
    return table(s, d, "region").select("r_name").crossJoin(table(s, d, "nation").select("n_name"))  # 5 x 25 rows


BANDS = [(0, 1.0, 11.0), (1, 11.0, 26.0), (2, 26.0, 51.0)]


@op("join_range", "SELECT band, count(*) AS n FROM lineitem JOIN (VALUES (0, 1, 11), (1, 11, 26), (2, 26, 51)) b(band, lo, hi) ON l_quantity >= lo AND l_quantity < hi GROUP BY band")
def join_range(s, d):
    bands = F.broadcast(s.createDataFrame(BANDS, "band int, lo double, hi double"))
    return table(s, d, "lineitem").join(bands, (F.col("l_quantity") >= F.col("lo")) & (F.col("l_quantity") < F.col("hi"))).groupBy("band").agg(N())


@op("join_nested_loop", f"SELECT array_to_string(p, ' & ') AS pattern, count(*) AS n FROM (VALUES (['PROMO', 'SMALL']), (['ECONOMY']), (['LARGE', 'MEDIUM'])) v(p) JOIN {BASKET} b ON list_has_all(b.items, p) GROUP BY p")
def join_nested_loop(s, d):
    patterns = s.createDataFrame([(["PROMO", "SMALL"],), (["ECONOMY"],), (["LARGE", "MEDIUM"],)], "pattern array<string>")
    return contained(_basket(s, d), patterns).groupBy(F.array_join("pattern", " & ").alias("pattern"), ).agg(N())


@op("join_asof", """SELECT p.event_id, c.event_id AS click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p
    ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts""")
def join_asof(s, d):
    """Latest click at or before each purchase, by one window over both: no range join."""
    e = table(s, d, "events").where(F.col("event_type").isin("purchase", "click"))
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1)).rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("click_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w))
    return seen.where("event_type = 'purchase'").select("event_id", "click_id")


@op("join_interval", "SELECT count(*) AS n FROM events e JOIN events x ON e.user_id = x.user_id AND e.event_type = 'error' AND x.ts > e.ts AND x.ts <= e.ts + INTERVAL 1 HOUR")
def join_interval(s, d):
    """Equi-join on the user and the hour, looked up in this hour and the next, then the exact test."""
    e = table(s, d, "events").select("user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    hour = F.floor(F.unix_micros("ts") / 3_600_000_000)
    left = e.where("event_type = 'error'").select("user_id", F.col("ts").alias("t0"), F.explode(F.array(hour, hour + 1)).alias("h"))
    right = e.select(F.col("user_id").alias("u"), F.col("ts").alias("t1"), hour.alias("h1"))
    met = left.join(right, (F.col("user_id") == F.col("u")) & (F.col("h") == F.col("h1")))
    return met.where((F.col("t1") > F.col("t0")) & (F.unix_micros("t1") - F.unix_micros("t0") <= 3_600_000_000)).agg(N())


@op("join_self_candidates", f"SELECT a, b, count(*) AS n FROM (SELECT x.i AS a, y.i AS b FROM (SELECT k, unnest(items) AS i FROM {BASKET}) x JOIN (SELECT k, unnest(items) AS i FROM {BASKET}) y ON x.k = y.k AND x.i < y.i) GROUP BY ALL")
def join_self_candidates(s, d):
    """Pairs inside each small set, without a self-join."""
    items = F.array_sort("items")
    pairs = F.flatten(F.transform(items, lambda x: F.transform(F.filter(items, lambda y: y > x), lambda y: F.struct(x.alias("a"), y.alias("b")))))
    return _basket(s, d).select(F.explode(pairs).alias("p")).groupBy("p.a", "p.b").agg(N())


LINE_KEY = "l_extendedprice DESC, l_linenumber, l_partkey, l_suppkey"


@op("lateral_topk", f"SELECT l_orderkey, l_extendedprice FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {LINE_KEY}) AS k FROM lineitem WHERE l_orderkey < 2000) WHERE k <= 2")
def lateral_topk(s, d):
    lines = table(s, d, "lineitem").where("l_orderkey < 2000")
    w = Window.partitionBy("l_orderkey").orderBy(F.desc("l_extendedprice"), "l_linenumber", "l_partkey", "l_suppkey")
    return lines.withColumn("k", F.row_number().over(w)).where("k <= 2").select("l_orderkey", "l_extendedprice")


@op("lateral_topk_whole", f"SELECT l_orderkey, l_extendedprice FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {LINE_KEY}) AS k FROM lineitem) WHERE k <= 2")
def lateral_topk_whole(s, d):
    w = Window.partitionBy("l_orderkey").orderBy(F.desc("l_extendedprice"), "l_linenumber", "l_partkey", "l_suppkey")
    return table(s, d, "lineitem").withColumn("k", F.row_number().over(w)).where("k <= 2").select("l_orderkey", "l_extendedprice")


# -- aggregates ---------------------------------------------------------------------------------------


@op("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS s, round(avg(l_discount), 6) AS a, min(l_tax) AS lo, max(l_tax) AS hi FROM lineitem GROUP BY ALL")
def agg_basic(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(N(), F.round(F.sum("l_quantity"), 2).alias("s"), F.round(F.avg("l_discount"), 6).alias("a"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"))


@op("agg_filtered", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'O') AS o, count(*) FILTER (WHERE l_linestatus <> 'O') AS f FROM lineitem GROUP BY 1")
def agg_filtered(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_linestatus") == "O").alias("o"), F.count_if(F.col("l_linestatus") != "O").alias("f"))


@op("agg_distinct", "SELECT p_brand, count(DISTINCT p_size) AS sizes FROM part GROUP BY 1")
def agg_distinct(s, d):
    return table(s, d, "part").groupBy("p_brand").agg(F.count_distinct("p_size").alias("sizes"))


@op("agg_approx_distinct")
def agg_approx_distinct(s, d):
    return table(s, d, "events").groupBy(F.to_date("ts").alias("day")).agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


@op("agg_sketches")
def agg_sketches(s, d):
    """HLL sketches per day, merged: distinct users without counting again."""
    daily = table(s, d, "events").groupBy(F.to_date("ts").alias("day")).agg(F.hll_sketch_agg("user_id", 14).alias("h"))
    return daily.agg(F.hll_sketch_estimate(F.hll_union_agg("h")).alias("users"))


@op("agg_max_by", "SELECT c_mktsegment, arg_max(c_custkey, c_acctbal) AS best FROM customer GROUP BY 1")
def agg_max_by(s, d):
    return table(s, d, "customer").groupBy("c_mktsegment").agg(F.max_by("c_custkey", "c_acctbal").alias("best"))


@op("agg_collect", f"SELECT k, array_to_string(list_sort(items), ' ') AS items FROM {BASKET}")
def agg_collect(s, d):
    return _basket(s, d).select("k", F.array_join(F.array_sort("items"), " ").alias("items"))


@op("agg_percentile", "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.25), 4) AS q1, round(quantile_cont(o_totalprice, 0.5), 4) AS q2 FROM orders GROUP BY 1")
def agg_percentile(s, d):
    return table(s, d, "orders").groupBy("o_orderstatus").agg(F.round(F.percentile("o_totalprice", 0.25), 4).alias("q1"), F.round(F.percentile("o_totalprice", 0.5), 4).alias("q2"))


@op("agg_mode", "SELECT c_mktsegment, status FROM (SELECT c_mktsegment, status, row_number() OVER (PARTITION BY c_mktsegment ORDER BY n DESC, status) AS k FROM (SELECT c_mktsegment, o_orderstatus AS status, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2)) WHERE k = 1")
def agg_mode(s, d):
    n = table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment", "o_orderstatus").count()
    return n.groupBy("c_mktsegment").agg(F.min_by("o_orderstatus", F.struct(-F.col("count"), F.col("o_orderstatus"))).alias("status"))


@op("grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def grouping_sets(s, d):
    return s.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM {t} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))", t=table(s, d, "lineitem"))


@op("rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(GROUPING(l_returnflag, l_linestatus) AS BIGINT) AS g FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rollup(s, d):
    return table(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(N(), F.grouping_id().alias("g"))


@op("cube", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(GROUPING(l_returnflag, l_linestatus) AS BIGINT) AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube(s, d):
    return table(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(N(), F.grouping_id().alias("g"))


@op("pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS F, count(*) FILTER (WHERE l_linestatus = 'O') AS O FROM lineitem GROUP BY 1")
def pivot(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count()


@op("unpivot", "SELECT o_orderkey, 'status' AS attr, o_orderstatus AS value FROM orders WHERE o_orderkey < 300 UNION ALL SELECT o_orderkey, 'priority', o_orderpriority FROM orders WHERE o_orderkey < 300")
def unpivot(s, d):
    o = table(s, d, "orders").where("o_orderkey < 300").select("o_orderkey", F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    return o.unpivot("o_orderkey", ["status", "priority"], "attr", "value")


@op("unpivot_whole", "SELECT o_orderkey, 'status' AS attr, o_orderstatus AS value FROM orders UNION ALL SELECT o_orderkey, 'priority', o_orderpriority FROM orders")
def unpivot_whole(s, d):
    o = table(s, d, "orders").select("o_orderkey", F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    return o.unpivot("o_orderkey", ["status", "priority"], "attr", "value")


@op("having", "SELECT p_brand, count(*) AS n FROM part GROUP BY 1 HAVING count(*) >= 80")
def having(s, d):
    return table(s, d, "part").groupBy("p_brand").agg(N()).where("n >= 80")


# -- windows and order ----------------------------------------------------------------------------------
BRANDS = "(SELECT p_brand, count(*) AS n FROM part GROUP BY 1)"


def _brands(s, d):
    return table(s, d, "part").groupBy("p_brand").agg(N())


@op("win_rank", f"SELECT p_brand, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER (ORDER BY n DESC) AS INT) AS rk, CAST(dense_rank() OVER (ORDER BY n DESC) AS INT) AS dr, round(percent_rank() OVER (ORDER BY n DESC), 6) AS pr, CAST(ntile(4) OVER w AS INT) AS nt FROM {BRANDS} WINDOW w AS (ORDER BY n DESC, p_brand)")
def win_rank(s, d):
    w, v = Window.orderBy(F.desc("n"), "p_brand"), Window.orderBy(F.desc("n"))  # a row for each brand
    return _brands(s, d).select("p_brand", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.ntile(4).over(w).alias("nt"))


@op("win_analytic", """SELECT event_id, lag(event_type) OVER w AS prev, lead(event_type) OVER w AS next, first_value(event_type) OVER w AS first, nth_value(event_type, 2) OVER w AS second
    FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def win_analytic(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.lag("event_type").over(w).alias("prev"), F.lead("event_type").over(w).alias("next"), F.first("event_type").over(w).alias("first"), F.nth_value("event_type", 2).over(w).alias("second"))


@op("win_frames", """SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS last3, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS near FROM events""")
def win_frames(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    v = Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-500, 0)
    return table(s, d, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("last3"), F.count(F.lit(1)).over(v).alias("near"))


@op("sort_nulls", "SELECT c_custkey, CAST(row_number() OVER (ORDER BY CASE WHEN c_acctbal >= 0 THEN c_acctbal END DESC NULLS LAST, c_custkey) AS INT) AS pos FROM customer QUALIFY pos <= 50")
def sort_nulls(s, d):
    c = table(s, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") >= 0, F.col("c_acctbal")).alias("b"))
    top = c.orderBy(F.col("b").desc_nulls_last(), "c_custkey").limit(50)
    return top.select("c_custkey", F.row_number().over(Window.orderBy(F.col("b").desc_nulls_last(), "c_custkey")).alias("pos"))  # 50 rows


@op("sort_nulls_whole", "SELECT c_custkey, row_number() OVER (ORDER BY CASE WHEN c_acctbal >= 0 THEN c_acctbal END DESC NULLS LAST, c_custkey) AS pos FROM customer")
def sort_nulls_whole(s, d):
    """Every row's place: a range sort, then the place within the part plus the rows of the parts before it, so no task holds all rows."""
    c = table(s, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") >= 0, F.col("c_acctbal")).alias("b"))
    order = [F.col("b").desc_nulls_last(), F.col("c_custkey")]
    # written once, so that both readings see the same parts
    parts = materialize(c.repartitionByRange(*order).withColumn("part", F.spark_partition_id()), "sorted")
    before = Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)
    counts = parts.groupBy(F.col("part").alias("p")).agg(N()).select("p", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ahead"))  # a row for each part
    placed = parts.withColumn("k", F.row_number().over(Window.partitionBy("part").orderBy(*order)))
    return placed.join(F.broadcast(counts), F.col("part") == F.col("p")).select("c_custkey", (F.col("k") + F.col("ahead")).cast("long").alias("pos"))


@op("topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk(s, d):
    return table(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")


@op("topk_per_group", "SELECT o_orderpriority, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def topk_per_group(s, d):
    """Spark pushes a group limit below the shuffle for this filter on row_number."""
    w = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(s, d, "orders").withColumn("k", F.row_number().over(w)).where("k <= 3").select("o_orderpriority", "o_orderkey")


@op("limit_offset", "SELECT c_custkey FROM customer ORDER BY c_acctbal, c_custkey LIMIT 10 OFFSET 25")
def limit_offset(s, d):
    return table(s, d, "customer").orderBy("c_acctbal", "c_custkey").offset(25).limit(10).select("c_custkey")


# -- sets -------------------------------------------------------------------------------------------------
OLD, NEW = "(SELECT DISTINCT l_partkey AS k FROM lineitem WHERE l_returnflag = 'R' AND l_quantity > 45)", "(SELECT DISTINCT l_partkey AS k FROM lineitem WHERE l_linestatus = 'O' AND l_quantity < 5)"


def _sides(s, d):
    l = table(s, d, "lineitem")
    return l.where("l_returnflag = 'R' AND l_quantity > 45").select(F.col("l_partkey").alias("k")).distinct(), l.where("l_linestatus = 'O' AND l_quantity < 5").select(F.col("l_partkey").alias("k")).distinct()


def _set(name: str, sql: str, method: str) -> None:
    @op(name, f"SELECT k FROM {OLD} a {sql} SELECT k FROM {NEW} b")
    def run(s, d):
        a, b = _sides(s, d)
        out = getattr(a, method)(b)
        return out.distinct() if name == "union" else out


for _name, _sql, _method in (("union", "UNION", "union"), ("union_all", "UNION ALL", "unionByName"), ("intersect", "INTERSECT", "intersect"), ("intersect_all", "INTERSECT ALL", "intersectAll"), ("except", "EXCEPT", "subtract"), ("except_all", "EXCEPT ALL", "exceptAll")):
    _set(_name, _sql, _method)

# -- functions ----------------------------------------------------------------------------------------------


@op("string_fns", "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substr(p_brand, 1, 5) AS b, replace(p_name, ' ', '_') AS r, concat(p_type, '-', p_brand) AS c, levenshtein(p_type, 'PROMO') AS l, regexp_extract(p_brand, '[0-9]+', 0) AS x, translate(p_type, 'AEO', 'aeo') AS t, trim(concat('  ', p_type, ' ')) AS tr FROM part")
def string_fns(s, d):
    return table(s, d, "part").select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").cast("long").alias("n"), F.substring("p_brand", 1, 5).alias("b"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("r"), F.concat("p_type", F.lit("-"), "p_brand").alias("c"), F.levenshtein("p_type", F.lit("PROMO")).cast("long").alias("l"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("x"), F.translate("p_type", "AEO", "aeo").alias("t"), F.trim(F.concat(F.lit("  "), "p_type", F.lit(" "))).alias("tr"))


@op("date_fns", "SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, month(o_orderdate) AS m, CAST(dayofweek(o_orderdate) AS BIGINT) + 1 AS dw, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS t, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS n, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH AS DATE) AS VARCHAR) AS later FROM orders")
def date_fns(s, d):
    day = F.to_date("o_orderdate")
    return table(s, d, "orders").select("o_orderkey", F.year(day).cast("long").alias("y"), F.quarter(day).cast("long").alias("q"), F.month(day).cast("long").alias("m"), F.dayofweek(day).cast("long").alias("dw"), F.trunc(day, "month").cast("string").alias("t"), F.date_diff(day, F.lit("1995-01-01").cast("date")).cast("long").alias("n"), F.add_months(day, 2).cast("string").alias("later"))


@op("math_fns", "SELECT c_custkey, round(log2(c_custkey + 1), 6) AS l, round(sqrt(c_custkey), 6) AS r, CAST(floor(c_acctbal) AS BIGINT) AS f, CAST(ceil(c_acctbal) AS BIGINT) AS c, greatest(c_acctbal, 0) AS g, least(c_acctbal, 0) AS e, (c_custkey % 7) AS m, abs(c_acctbal) AS a, round(CASE WHEN c_custkey % 5 = 0 THEN NULL ELSE 1.0 / (c_custkey % 5) END, 6) AS d FROM customer")
def math_fns(s, d):
    k, b = F.col("c_custkey"), F.col("c_acctbal")
    return table(s, d, "customer").select("c_custkey", F.round(F.log2(k + 1), 6).alias("l"), F.round(F.sqrt(k), 6).alias("r"), F.floor(b).alias("f"), F.ceil(b).alias("c"), F.greatest(b, F.lit(0.0)).alias("g"), F.least(b, F.lit(0.0)).alias("e"), F.pmod(k, F.lit(7)).alias("m"), F.abs(b).alias("a"), F.round(F.try_divide(F.lit(1.0), k % 5), 6).alias("d"))


@op("array_fns", f"SELECT k, len(items) AS n, array_to_string(list_sort(list_distinct(list_concat(items, ['PROMO', 'X']))), ' ') AS u, array_to_string(list_sort(list_intersect(items, ['PROMO', 'SMALL'])), ' ') AS i, array_to_string(list_sort(list_filter(items, lambda x: x <> 'PROMO')), ' ') AS e, array_to_string(list_sort(items)[1:2], ' ') AS s, array_to_string(list_transform(list_sort(items), lambda x: lower(x)), ' ') AS t, list_sum(list_transform(items, lambda x: length(x)))::BIGINT AS a FROM {BASKET}")
def array_fns(s, d):
    i, two = F.col("items"), F.array(F.lit("PROMO"), F.lit("SMALL"))
    join = lambda x: F.array_join(x, " ")
    return _basket(s, d).select("k", F.size(i).cast("long").alias("n"), join(F.array_sort(F.array_union(i, F.array(F.lit("PROMO"), F.lit("X"))))).alias("u"), join(F.array_sort(F.array_intersect(i, two))).alias("i"), join(F.array_sort(F.array_except(i, F.array(F.lit("PROMO"))))).alias("e"), join(F.slice(F.array_sort(i), 1, 2)).alias("s"), join(F.transform(F.array_sort(i), F.lower)).alias("t"), F.aggregate(i, F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("a"))


@op("map_fns", "SELECT l_orderkey, string_agg(concat(l_returnflag, '=', n), ' ' ORDER BY l_returnflag) AS m FROM (SELECT l_orderkey, l_returnflag, count(*) AS n FROM lineitem GROUP BY ALL) WHERE n > 1 GROUP BY 1")
def map_fns(s, d):
    n = table(s, d, "lineitem").groupBy("l_orderkey", "l_returnflag").count()
    m = n.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_returnflag", "count"))).alias("m"))
    kept = m.select("l_orderkey", F.map_filter("m", lambda k, v: v > 1).alias("m")).where(F.cardinality("m") > 0)
    entries = F.array_sort(F.transform(F.map_entries("m"), lambda e: F.concat(e["key"], F.lit("="), e["value"].cast("string"))))
    return kept.select("l_orderkey", F.array_join(entries, " ").alias("m"))


@op("json_fns", "SELECT event_id, CAST(json_extract(props, '$.k') AS INT) AS k FROM events")
def json_fns(s, d):
    return table(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@op("explode", f"SELECT item, count(*) AS n FROM (SELECT unnest(items) AS item FROM {BASKET}) GROUP BY 1")
def explode(s, d):
    return _basket(s, d).select(F.explode("items").alias("item")).groupBy("item").agg(N())


@op("posexplode", "SELECT vec_id, CAST(i - 1 AS INT) AS pos FROM (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings) WHERE x > 0.3")
def posexplode(s, d):
    return table(s, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "x")).where(F.col("x") > F.lit(0.3)).select("vec_id", "pos")


@op("bitmap_support", "SELECT count(DISTINCT o_orderkey) AS n FROM orders WHERE o_orderstatus = 'F' AND o_orderpriority = '1-URGENT'")
def bitmap_support(s, d):
    """Support of a pair of items from bitmaps of 32,768 rows: built per item, met bucket by bucket."""
    o = table(s, d, "orders").select("o_orderkey", "o_orderstatus", "o_orderpriority")

    def bits(cond, name):
        return o.where(cond).groupBy(F.bitmap_bucket_number("o_orderkey").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("o_orderkey")).alias(name))

    both = bits("o_orderstatus = 'F'", "x").unionByName(bits("o_orderpriority = '1-URGENT'", "x"))
    met = both.groupBy("b").agg(F.count(F.lit(1)).alias("k"), F.bitmap_and_agg("x").alias("x")).where("k = 2")
    return met.agg(F.coalesce(F.sum(F.bitmap_count("x")), F.lit(0)).alias("n"))


@op("sample_arith", "SELECT o_orderstatus, count(*) AS n FROM orders WHERE (o_orderkey * 2654435761) % 4294967296 < 429496730 GROUP BY 1")
def sample_arith(s, d):
    """A sampling operator: a tenth of the rows by key arithmetic."""
    return table(s, d, "orders").where((F.col("o_orderkey") * 2654435761) % 4294967296 < 429496730).groupBy("o_orderstatus").agg(N())


@op("stratified")
def stratified(s, d):
    return table(s, d, "labels").sampleBy("toxic", {0: 0.2, 1: 1.0}, seed=5).groupBy("toxic").agg(N())


@op("band_equal", "SELECT CAST(least(4, greatest(0, floor((o_totalprice - 1000) / (499000 / 5)))) AS INT) AS band, count(*) AS n FROM orders GROUP BY 1")
def band_equal(s, d):
    return table(s, d, "orders").groupBy(encode.band_equal(F.col("o_totalprice"), 1000, 500000, 5).alias("band")).agg(N())


@op("band_quantile", "WITH c AS (SELECT quantile_cont(o_totalprice, 0.25) AS a, quantile_cont(o_totalprice, 0.5) AS b, quantile_cont(o_totalprice, 0.75) AS c FROM orders) SELECT CAST((o_totalprice >= a)::INT + (o_totalprice >= b)::INT + (o_totalprice >= c)::INT AS INT) AS band, count(*) AS n FROM orders, c GROUP BY 1")
def band_quantile(s, d):
    o = table(s, d, "orders")
    return o.groupBy(encode.band_cuts(F.col("o_totalprice"), encode.quantile_cuts(o, "o_totalprice", 4)).alias("band")).agg(N())


@op("band_cuts", "SELECT CAST((l_quantity >= 11)::INT + (l_quantity >= 31)::INT AS INT) AS band, count(*) AS n FROM lineitem GROUP BY 1")
def band_cuts(s, d):
    return table(s, d, "lineitem").groupBy(encode.band_cuts(F.col("l_quantity"), [11.0, 31.0]).alias("band")).agg(N())


@op("band_entropy", f"""WITH c AS (SELECT l_quantity AS v, sum(CASE WHEN l_returnflag = 'R' AND l_quantity > 30 THEN 1 ELSE 0 END) AS c1, count(*) - sum(CASE WHEN l_returnflag = 'R' AND l_quantity > 30 THEN 1 ELSE 0 END) AS c0 FROM lineitem GROUP BY 1),
    b AS (SELECT v, coalesce(sum(c1) OVER w, 0) AS n1, coalesce(sum(c0) OVER w, 0) AS n0, sum(c1) OVER () AS t1, sum(c0) OVER () AS t0 FROM c WINDOW w AS (ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING))
    SELECT v AS cut, round({measures.info_gain_sql(['n1', 'n0'], ['t1', 't0'])}, 6) AS gain FROM b ORDER BY gain DESC, cut LIMIT 1""")
def band_entropy(s, d):
    l = table(s, d, "lineitem").select("l_quantity", ((F.col("l_returnflag") == "R") & (F.col("l_quantity") > 30)).cast("int").alias("label"))
    return encode.entropy_cut(l, "l_quantity", "label")


PART_COUNTS = "(SELECT p_type, sum(p_partkey % 3 // 2)::BIGINT AS n1, count(*) - sum(p_partkey % 3 // 2)::BIGINT AS n0 FROM part GROUP BY 1), (SELECT sum(p_partkey % 3 // 2)::BIGINT AS p, count(*) - sum(p_partkey % 3 // 2)::BIGINT AS n FROM part)"
PART_GAIN = f"SELECT p_type, round({measures.info_gain_sql(['n1', 'n0'], ['p', 'n'])}, 6) AS gain FROM {PART_COUNTS}"


def _part_counts(s, d) -> DataFrame:
    y = F.floor((F.col("p_partkey") % 3) / 2).cast("long")
    part = table(s, d, "part").withColumn("y", y)
    total = part.agg(F.sum("y").alias("p"), (F.count(F.lit(1)) - F.sum("y")).alias("n"))
    return part.groupBy("p_type").agg(F.sum("y").alias("n1"), (F.count(F.lit(1)) - F.sum("y")).alias("n0")).crossJoin(F.broadcast(total))  # one row


@op("sql_function", PART_GAIN)
def sql_function(s, d):
    register(s)
    return s.sql("SELECT p_type, round(sc_info_gain(n1, n0, p, n), 6) AS gain FROM {t}", t=_part_counts(s, d))


@op("pandas_udf", PART_GAIN)
def pandas_udf(s, d):
    @F.pandas_udf("double")
    def gain(n1: pd.Series, n0: pd.Series, p: pd.Series, n: pd.Series) -> pd.Series:
        counts, totals = pd.concat([n1, n0], axis=1).to_numpy(), pd.concat([p, n], axis=1).to_numpy()
        return pd.Series(measures.scores("info_gain", counts, totals), dtype="float64")

    return _part_counts(s, d).select("p_type", F.round(gain("n1", "n0", "p", "n"), 6).alias("gain"))


@op("grouped_pandas", "SELECT p_type, arg_max(p_size, n * 1000 - p_size) AS most FROM (SELECT p_type, p_size, count(*) AS n FROM part GROUP BY ALL) GROUP BY 1")
def grouped_pandas(s, d):
    """Groups are pre-aggregated, so each is a few rows."""
    def most(g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values(["count", "p_size"], ascending=[False, True])
        return pd.DataFrame({"p_type": [g.p_type.iloc[0]], "most": [g.p_size.iloc[0]]})

    return table(s, d, "part").groupBy("p_type", "p_size").count().groupBy("p_type").applyInPandas(most, "p_type string, most int")


@op("udtf_subsets", f"SELECT a AS pattern, count(*) AS n FROM (SELECT unnest(items) AS a FROM {BASKET} UNION ALL SELECT concat(x.i, ' & ', y.i) FROM (SELECT k, unnest(items) AS i FROM {BASKET}) x JOIN (SELECT k, unnest(items) AS i FROM {BASKET}) y ON x.k = y.k AND x.i < y.i) GROUP BY 1")
def udtf_subsets(s, d):
    """All subsets of one or two items of each row, by a Python table function."""
    @F.udtf(returnType="pattern: string")
    class Subsets:
        def eval(self, items: list):
            from itertools import combinations

            for k in (1, 2):
                for c in combinations(sorted(items), k):
                    yield (" & ".join(c),)

    s.udtf.register("sc_subsets", Subsets)
    return s.sql("SELECT f.pattern, count(*) AS n FROM {t} t, LATERAL sc_subsets(t.items) f GROUP BY f.pattern", t=_basket(s, d))


@op("map_arrow", "SELECT o_orderkey, round(o_totalprice * 2, 2) AS twice FROM orders")
def map_arrow(s, d):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pc.round(pc.multiply(b.column(1), 2.0), 2)], names=["o_orderkey", "twice"])

    return table(s, d, "orders").select("o_orderkey", "o_totalprice").mapInArrow(run, "o_orderkey long, twice double")


@op("map_pandas", "SELECT o_orderstatus, length(o_orderstatus || o_orderpriority) AS n FROM orders")
def map_pandas(s, d):
    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            yield pd.DataFrame({"o_orderstatus": p.o_orderstatus, "n": (p.o_orderstatus + p.o_orderpriority).str.len()})

    return table(s, d, "orders").select("o_orderstatus", "o_orderpriority").mapInPandas(run, T.StructType([T.StructField("o_orderstatus", T.StringType()), T.StructField("n", T.LongType())]))
