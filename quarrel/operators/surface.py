"""What a user does around detection: violations, updates and relations scanned, joined, summed, ranked and compared.

Each entry is a query and the SQL of the same answer."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..catalog import LINE
from ..sources.tables import LINE_TID, round_trip

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


class T:
    """Tables by attribute."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self._spark, self._dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return self._spark.read.parquet(f"{self._dir}/{name}.parquet")


def op(key: str, sql: str | None = None):
    def put(f):
        QUERIES[key] = lambda spark, sf_dir: f(T(spark, sf_dir))
        if sql:
            ORACLES[key] = sql
        return f

    return put


def vio(t: T) -> DataFrame:
    """Open lines of closed orders, as (o, l, cust, price)."""
    o, i = t.orders.where("o_orderstatus = 'F'"), t.lineitem.where("l_linestatus = 'O'")
    return o.join(i, F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_orderkey").alias("o"), F.expr(LINE_TID).alias("l"), F.col("o_custkey").alias("cust"), F.col("o_orderpriority").alias("prio"), F.col("l_quantity").alias("qty"), F.col("l_suppkey").alias("supp"))


VIO = f"(SELECT o.o_orderkey AS o, {LINE.format('l')} AS l, o_custkey AS cust, o_orderpriority AS prio, l_quantity AS qty, l_suppkey AS supp FROM orders o JOIN lineitem l ON o_orderkey = l_orderkey WHERE o_orderstatus = 'F' AND l_linestatus = 'O')"


def _temp(t: T) -> str:
    """A folder that driver and executors share."""
    sc = t._spark.sparkContext
    base = sc.getCheckpointDir()
    if not base:
        import tempfile

        sc.setCheckpointDir(t._spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp())
        base = sc.getCheckpointDir()
    return f"{base}/surface-{uuid.uuid4().hex}"


# scans and sinks
op("scan_parquet", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderkey > 100")(lambda t: t.orders.where("o_orderkey > 100").select("o_orderkey", "o_orderstatus"))
op("scan_csv", "SELECT n_nationkey, n_name FROM nation")(lambda t: round_trip(t.nation.select("n_nationkey", "n_name"), _temp(t), "csv"))
op("scan_json", "SELECT c_custkey, c_name, c_acctbal FROM customer")(lambda t: round_trip(t.customer.select("c_custkey", "c_name", "c_acctbal"), _temp(t), "json"))
op("scan_orc", "SELECT s_suppkey, s_name, s_acctbal FROM supplier")(lambda t: round_trip(t.supplier.select("s_suppkey", "s_name", "s_acctbal"), _temp(t), "orc"))
op("scan_text", "SELECT n_name AS value FROM nation")(lambda t: round_trip(t.nation.select(F.col("n_name").alias("value")), _temp(t), "text"))
op("sink_parquet_partitioned", f"SELECT prio, count(*) AS n FROM {VIO} GROUP BY prio")(lambda t: round_trip(vio(t).select("o", "l", "prio"), _temp(t), "parquet", ["prio"]).groupBy("prio").agg(F.count(F.lit(1)).alias("n")))
op("sink_jsonl", f"SELECT o, cust FROM {VIO}")(lambda t: round_trip(vio(t).select("o", "cust"), _temp(t), "json"))


@op("sink_table", f"SELECT cust, count(*) AS n FROM {VIO} GROUP BY cust")
def _table(t):
    name = f"vio_{uuid.uuid4().hex}"
    vio(t).write.bucketBy(4, "cust").sortBy("cust").saveAsTable(name)
    return t._spark.table(name).groupBy("cust").agg(F.count(F.lit(1)).alias("n"))


# projections and filters
op("proj_rule_columns", "SELECT o_orderkey, o_orderdate FROM orders")(lambda t: t.orders.select("o_orderkey", "o_orderdate"))
op("filter_const", "SELECT o_orderkey FROM orders WHERE o_orderpriority = '1-URGENT'")(lambda t: t.orders.where("o_orderpriority = '1-URGENT'").select("o_orderkey"))
op("filter_in", "SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")(lambda t: t.customer.where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select("c_custkey"))
op("filter_between", "SELECT p_partkey FROM part WHERE p_size BETWEEN 10 AND 20")(lambda t: t.part.where(F.col("p_size").between(10, 20)).select("p_partkey"))
op("filter_like", "SELECT c_custkey FROM customer WHERE c_name LIKE '%7'")(lambda t: t.customer.where(F.col("c_name").like("%7")).select("c_custkey"))
op("filter_null_safe", "SELECT e.event_id FROM events e WHERE nullif(event_type, 'click') IS NOT DISTINCT FROM NULL")(lambda t: t.events.where(F.nullif(F.col("event_type"), F.lit("click")).eqNullSafe(F.lit(None))).select("event_id"))
op("case_when_label", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'negative' WHEN c_acctbal < 1000 THEN 'low' ELSE 'fine' END AS label FROM customer")(lambda t: t.customer.select("c_custkey", F.when(F.col("c_acctbal") < 0, "negative").when(F.col("c_acctbal") < 1000, "low").otherwise("fine").alias("label")))

# joins
_JOIN = "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey"
op("join_inner_hash", _JOIN)(lambda t: t.orders.join(t.customer.hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name"))
op("join_sort_merge", _JOIN)(lambda t: t.orders.join(t.customer.hint("merge"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name"))
op("join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")(lambda t: t.customer.join(F.broadcast(t.nation), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"))
op("join_left", f"SELECT c_custkey, o FROM customer LEFT JOIN {VIO} v ON cust = c_custkey")(lambda t: t.customer.join(vio(t), F.col("cust") == F.col("c_custkey"), "left").select("c_custkey", "o"))
op("join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS na, b.n AS nb FROM (SELECT o_custkey AS k, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY 1) a FULL JOIN (SELECT o_custkey AS k, count(*) AS n FROM orders WHERE o_orderstatus = 'O' GROUP BY 1) b ON a.k = b.k")(
    lambda t: (lambda s: t.orders.where(f"o_orderstatus = '{s[0]}'").groupBy(F.col("o_custkey").alias("k")).agg(F.count(F.lit(1)).alias("na")).join(t.orders.where(f"o_orderstatus = '{s[1]}'").groupBy(F.col("o_custkey").alias("k")).agg(F.count(F.lit(1)).alias("nb")), "k", "full"))("FO")
)
op("join_semi", f"SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT o FROM {VIO})")(lambda t: t.orders.join(vio(t), F.col("o_orderkey") == F.col("o"), "left_semi").select("o_orderkey"))
op("join_anti", f"SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT o FROM {VIO})")(lambda t: t.orders.join(vio(t), F.col("o_orderkey") == F.col("o"), "left_anti").select("o_orderkey"))


@op("join_theta_cell", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a, supplier b WHERE a.s_suppkey < b.s_suppkey AND a.s_acctbal > b.s_acctbal + 8000")
def _theta(t):
    from ..plans.blocks import detect_cells
    from ..rules import parse_rule
    from ..sources.tables import SPECS, Database

    # an inequality join with an offset, as a rule over a derived attribute
    sup = SPECS["supplier"].prepared(t.supplier).withColumn("limit_", F.col("s_acctbal") + 8000)
    rule = parse_rule("supplier(a), supplier(b), a.s_suppkey < b.s_suppkey => a.s_acctbal <= b.limit_")
    return detect_cells(rule, Database({"supplier": sup}, {"supplier": SPECS["supplier"]})).select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"))


def band_join(left: DataFrame, right: DataFrame, a: str, b: str, width: int) -> DataFrame:
    """|a - b| <= width, by neighbouring buckets."""
    x = left.withColumn("_k", F.floor(F.col(a) / width))
    y = right.withColumn("_k", F.explode(F.array(*[F.floor(F.col(b) / width) + d for d in (-1, 0, 1)])))
    return x.join(y, "_k").where(F.abs(F.col(a) - F.col(b)) <= width).drop("_k")


op("join_band", "SELECT s_suppkey, c_custkey FROM supplier JOIN customer ON abs(CAST(round(s_acctbal) AS BIGINT) - CAST(round(c_acctbal) AS BIGINT)) <= 3")(
    lambda t: band_join(t.supplier.select("s_suppkey", F.round("s_acctbal").cast("long").alias("x")), t.customer.select("c_custkey", F.round("c_acctbal").cast("long").alias("y")), "x", "y", 3).select("s_suppkey", "c_custkey")
)


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """For each row of `left` (key, at, …) the value of the last row of `right` (key, at, value) not after it: one sort of
    both sides together."""
    cols = [c for c in left.columns if c not in (key, at)]
    both = left.withColumn(value, F.lit(None)).withColumn("_side", F.lit(1)).unionByName(right.select(key, at, value, F.lit(0).alias("_side")), allowMissingColumns=True)
    w = W.partitionBy(key).orderBy(at, "_side").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, True).over(w)).where("_side = 1").select(key, at, *cols, value)


op("join_asof", "SELECT o_orderkey, max(event_id) AS event_id FROM orders LEFT JOIN (SELECT user_id, event_id, ts FROM events) e ON user_id = o_custkey AND ts <= o_orderdate + INTERVAL 7000 DAY GROUP BY o_orderkey")(
    lambda t: asof_join(t.orders.select(F.col("o_custkey").alias("k"), F.expr("o_orderdate + interval 7000 days").alias("at"), "o_orderkey"), t.events.select(F.col("user_id").alias("k"), F.col("ts").alias("at"), "event_id"), "k", "at", "event_id").select("o_orderkey", "event_id")
)
op("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")(
    lambda t: t.events.alias("a").join(t.events.alias("b"), F.expr("a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour")).select(F.col("a.event_id").alias("a"), F.col("b.event_id").alias("b"))
)
op("join_self", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")(lambda t: t.nation.alias("a").join(t.nation.alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b")))
op("join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")(lambda t: t.region.select("r_name").crossJoin(t.nation.select("n_name")))
op("join_null_safe", "SELECT count(*) AS n FROM (SELECT nullif(event_type, 'view') AS e FROM events) a JOIN (SELECT nullif(event_type, 'view') AS e FROM events) b ON a.e IS NOT DISTINCT FROM b.e")(
    # rows of a key are counted on both sides first, so that no pair is made
    lambda t: (lambda x: x.alias("a").join(x.alias("b"), F.col("a.e").eqNullSafe(F.col("b.e"))).agg(F.coalesce(F.sum(F.col("a.n") * F.col("b.n")), F.lit(0)).alias("n")))(t.events.groupBy(F.nullif("event_type", F.lit("view")).alias("e")).agg(F.count(F.lit(1)).alias("n")))
)

# aggregations
op("agg_by_priority", f"SELECT prio, count(*) AS n, CAST(sum(qty) AS DOUBLE) AS qty FROM {VIO} GROUP BY prio")(lambda t: vio(t).groupBy("prio").agg(F.count(F.lit(1)).alias("n"), F.sum("qty").alias("qty")))
op("agg_distinct_tuples", f"SELECT count(DISTINCT o) AS orders, count(DISTINCT l) AS lines FROM {VIO}")(lambda t: vio(t).agg(F.countDistinct("o").alias("orders"), F.countDistinct("l").alias("lines")))
op("agg_fd_groups", "SELECT l_orderkey, l_linenumber, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY ALL HAVING count(DISTINCT l_partkey) > 1")(lambda t: t.lineitem.groupBy("l_orderkey", "l_linenumber").agg(F.countDistinct("l_partkey").alias("n")).where("n > 1"))
op("agg_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")(lambda t: t.orders.rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")))
op("agg_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")(lambda t: t.orders.cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")))
op("agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")(lambda t: t._spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM {x} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", x=t.lineitem))
op("agg_pivot", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'O') AS \"O\", count(*) FILTER (l_linestatus = 'F') AS \"F\" FROM lineitem GROUP BY l_returnflag")(lambda t: t.lineitem.groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).count())
op("agg_approx_distinct")(lambda t: t.lineitem.agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")))
op("agg_percentile", "SELECT quantile_cont(l_quantity, 0.5) AS median, quantile_cont(l_quantity, 0.9) AS p90 FROM lineitem")(lambda t: t.lineitem.agg(F.percentile("l_quantity", 0.5).alias("median"), F.percentile("l_quantity", 0.9).alias("p90")))
op("agg_collect", f"SELECT cust, list_sort(list(DISTINCT o)) AS os FROM {VIO} GROUP BY cust")(lambda t: vio(t).groupBy("cust").agg(F.array_sort(F.collect_set("o")).alias("os")))
op("agg_having", f"SELECT cust, count(*) AS n FROM {VIO} GROUP BY cust HAVING count(*) > 10")(lambda t: vio(t).groupBy("cust").agg(F.count(F.lit(1)).alias("n")).where("n > 10"))
op("agg_filter_clause", "SELECT c_nationkey, count(*) FILTER (c_acctbal < 0) AS negative, count(*) AS n FROM customer GROUP BY c_nationkey")(lambda t: t.customer.groupBy("c_nationkey").agg(F.count_if(F.col("c_acctbal") < 0).alias("negative"), F.count(F.lit(1)).alias("n")))
op("agg_corr", "SELECT round(corr(l_quantity, l_extendedprice), 6) AS c FROM lineitem")(lambda t: t.lineitem.agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("c")))

# windows
_w = lambda *p: W.partitionBy(*p)
op("win_row_number", f"SELECT cust, l, row_number() OVER (PARTITION BY cust ORDER BY l, o) AS r FROM {VIO}")(lambda t: vio(t).select("cust", "l", F.row_number().over(_w("cust").orderBy("l", "o")).alias("r")))
op("win_rank", f"SELECT cust, l, rank() OVER (PARTITION BY cust ORDER BY qty) AS r FROM {VIO}")(lambda t: vio(t).select("cust", "l", F.rank().over(_w("cust").orderBy("qty")).alias("r")))
op("win_dense_rank", "SELECT c_custkey, dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS r FROM customer")(lambda t: t.customer.select("c_custkey", F.dense_rank().over(_w("c_nationkey").orderBy("c_mktsegment")).alias("r")))
op("win_ntile", "SELECT s_suppkey, ntile(4) OVER (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey) AS t FROM supplier")(lambda t: t.supplier.select("s_suppkey", F.ntile(4).over(_w("s_nationkey").orderBy("s_acctbal", "s_suppkey")).alias("t")))
op("win_lag_lead", "SELECT conv_id, turn, lag(role) OVER w AS before, lead(role) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")(lambda t: t.conversations.select("conv_id", "turn", F.lag("role").over(_w("conv_id").orderBy("turn")).alias("before"), F.lead("role").over(_w("conv_id").orderBy("turn")).alias("after")))
op("win_running_max", "SELECT p_partkey, max(p_retailprice) OVER (PARTITION BY p_partkey // 1000 ORDER BY p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS m FROM part")(lambda t: t.part.select("p_partkey", F.max("p_retailprice").over(_w(F.floor(F.col("p_partkey") / 1000)).orderBy("p_partkey").rowsBetween(W.unboundedPreceding, -1)).alias("m")))
op("win_rows_frame", "SELECT event_id, sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS 2 PRECEDING) > 50 AS busy FROM events")(lambda t: t.events.select("event_id", (F.sum("value").over(_w("user_id").orderBy("event_id").rowsBetween(-2, 0)) > 50).alias("busy")))
op("win_range_frame", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS n FROM part")(lambda t: t.part.select("p_partkey", F.count(F.lit(1)).over(_w("p_brand").orderBy("p_size").rangeBetween(-2, 2)).alias("n")))
op("win_first_last", "SELECT DISTINCT user_id, first_value(event_type) OVER w AS f, last_value(event_type) OVER w AS l FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda t: (lambda w: t.events.select("user_id", F.first("event_type").over(w).alias("f"), F.last("event_type").over(w).alias("l")).distinct())(_w("user_id").orderBy("event_id").rowsBetween(W.unboundedPreceding, W.unboundedFollowing))
)
op("win_percent_rank", "SELECT s_suppkey, round(percent_rank() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal), 6) AS r FROM supplier")(lambda t: t.supplier.select("s_suppkey", F.round(F.percent_rank().over(_w("s_nationkey").orderBy("s_acctbal")), 6).alias("r")))

# sort, limit, top-k
op("top_customers", f"SELECT cust, count(*) AS n FROM {VIO} GROUP BY cust ORDER BY n DESC, cust LIMIT 10")(lambda t: vio(t).groupBy("cust").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "cust").limit(10))
op("topk_per_priority", f"SELECT prio, cust, n FROM (SELECT prio, cust, count(*) AS n FROM {VIO} GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY prio ORDER BY n DESC, cust) <= 3")(lambda t: vio(t).groupBy("prio", "cust").agg(F.count(F.lit(1)).alias("n")).withColumn("r", F.row_number().over(_w("prio").orderBy(F.desc("n"), "cust"))).where("r <= 3").drop("r"))
op("sort_nulls", "SELECT event_id, nullif(event_type, 'click') AS e FROM events ORDER BY e NULLS LAST, event_id LIMIT 20")(lambda t: t.events.select("event_id", F.nullif("event_type", F.lit("click")).alias("e")).orderBy(F.asc_nulls_last("e"), "event_id").limit(20))
op("limit_exists", f"SELECT count(*) > 0 AS violated FROM (SELECT 1 FROM {VIO} LIMIT 1)")(lambda t: vio(t).limit(1).agg((F.count(F.lit(1)) > 0).alias("violated")))

# set operations
_F, _O = "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F'", "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'O'"
_s = lambda t, s: t.orders.where(f"o_orderstatus = '{s}'").select(F.col("o_custkey").alias("k"))
op("set_union", f"{_F} UNION {_O}")(lambda t: _s(t, "F").union(_s(t, "O")).distinct())
op("set_union_all", f"{_F} UNION ALL {_O}")(lambda t: _s(t, "F").unionAll(_s(t, "O")))
op("set_intersect", f"{_F} INTERSECT {_O}")(lambda t: _s(t, "F").intersect(_s(t, "O")))
op("set_except", f"{_F} EXCEPT {_O}")(lambda t: _s(t, "F").subtract(_s(t, "O")))
op("set_except_all", f"{_F} EXCEPT ALL {_O}")(lambda t: _s(t, "F").exceptAll(_s(t, "O")))

# strings
op("str_normalize", "SELECT p_partkey, regexp_replace(trim(lower(p_name)), '[^a-z0-9]+', ' ', 'g') AS n FROM part")(lambda t: t.part.select("p_partkey", F.regexp_replace(F.trim(F.lower("p_name")), "[^a-z0-9]+", " ").alias("n")))
op("str_similarity", "SELECT a.n_name AS a, b.n_name AS b, levenshtein(a.n_name, b.n_name) AS d FROM nation a, nation b WHERE a.n_nationkey < b.n_nationkey")(lambda t: t.nation.alias("a").join(t.nation.alias("b"), F.expr("a.n_nationkey < b.n_nationkey")).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"), F.levenshtein("a.n_name", "b.n_name").alias("d")))
op("str_tokens", "SELECT item_id, len(list_distinct(string_split(lower(text), ' '))) AS n FROM benchmark")(lambda t: t.benchmark.select("item_id", F.size(F.array_distinct(F.split(F.lower("text"), " "))).cast("long").alias("n")))
op("str_url_parts", "SELECT page_id, regexp_extract(url, '^https?://([^/]+)/', 1) AS host, regexp_extract(url, '^https?://[^/]+/([a-z]{2})/', 1) AS lang FROM pages")(lambda t: t.pages.select("page_id", F.regexp_extract("url", "^https?://([^/]+)/", 1).alias("host"), F.regexp_extract("url", "^https?://[^/]+/([a-z]{2})/", 1).alias("lang")))
op("str_mask", "SELECT c_custkey, regexp_replace(c_name, '[0-9]', '#', 'g') AS m FROM customer")(lambda t: t.customer.select("c_custkey", F.regexp_replace("c_name", "[0-9]", "#").alias("m")))
op("str_split_concat", "SELECT n_nationkey, concat_ws('-', n_name, n_regionkey) AS s FROM nation")(lambda t: t.nation.select("n_nationkey", F.concat_ws("-", "n_name", F.col("n_regionkey").cast("string")).alias("s")))

# dates
op("dt_trunc", "SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS m, count(*) AS n FROM orders GROUP BY 1")(lambda t: t.orders.groupBy(F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m")).agg(F.count(F.lit(1)).alias("n")))
op("dt_diff", "SELECT o_orderkey, l_linenumber, l_partkey, date_diff('day', o_orderdate::DATE, l_shipdate::DATE) AS days FROM orders JOIN lineitem ON o_orderkey = l_orderkey")(lambda t: t.orders.join(t.lineitem, F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "l_linenumber", "l_partkey", F.date_diff("l_shipdate", "o_orderdate").cast("long").alias("days")))
op("dt_add_interval", "SELECT o_orderkey, o_orderdate + INTERVAL 30 DAY AS due FROM orders")(lambda t: t.orders.select("o_orderkey", F.expr("o_orderdate + interval 30 days").alias("due")))
op("dt_parts", "SELECT CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, count(*) AS n FROM orders GROUP BY ALL")(lambda t: t.orders.groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n")))
op("dt_bucket", "SELECT epoch_us(ts) // 900000000 AS b, count(*) AS n FROM events GROUP BY 1")(lambda t: t.events.groupBy(F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 900000000).alias("b")).agg(F.count(F.lit(1)).alias("n")))

# numbers
op("math_round_mod", "SELECT p_partkey, p_partkey % 7 AS m, round(p_retailprice, 1) AS r FROM part")(lambda t: t.part.select("p_partkey", (F.col("p_partkey") % 7).alias("m"), F.round("p_retailprice", 1).alias("r")))
op("math_bucket", "SELECT CAST(floor(c_acctbal / 1000) AS BIGINT) AS b, count(*) AS n FROM customer GROUP BY 1")(lambda t: t.customer.groupBy(F.floor(F.col("c_acctbal") / 1000).alias("b")).agg(F.count(F.lit(1)).alias("n")))
op("math_log_ratio", "SELECT l_orderkey, round(ln(l_extendedprice / l_quantity), 6) AS r FROM lineitem")(lambda t: t.lineitem.select("l_orderkey", F.round(F.log(F.col("l_extendedprice") / F.col("l_quantity")), 6).alias("r")))


@op("math_cosine", "SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) AS c FROM embeddings a JOIN embeddings b ON a.vec_id + 1 = b.vec_id")
def _cos(t):
    from ..functions.models import cosine

    a, b = t.embeddings.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x")), t.embeddings.select(F.col("vec_id").alias("b"), F.col("embedding").alias("y"))
    return a.join(b, F.expr("a + 1 = b")).select("a", "b", F.round(cosine(F.col("x"), F.col("y")), 6).alias("c"))


# arrays, maps, structs, JSON
op("arr_explode_tuples", f"SELECT o, unnest([CAST(o AS VARCHAR), l]) AS tid FROM {VIO}")(lambda t: vio(t).select("o", F.explode(F.array(F.col("o").cast("string"), "l")).alias("tid")))
op("arr_jaccard", "WITH t AS (SELECT item_id, list_distinct(string_split(text, ' ')) AS w FROM benchmark) SELECT a.item_id AS a, b.item_id AS b, round(len(list_intersect(a.w, b.w)) / len(list_distinct(list_concat(a.w, b.w))), 6) AS j FROM t a JOIN t b ON a.item_id + 1 = b.item_id")(
    lambda t: (lambda x: x.alias("a").join(x.alias("b"), F.expr("a.item_id + 1 = b.item_id")).select(F.col("a.item_id").alias("a"), F.col("b.item_id").alias("b"), F.round(F.size(F.array_intersect("a.w", "b.w")) / F.size(F.array_union("a.w", "b.w")), 6).alias("j")))(t.benchmark.select("item_id", F.array_distinct(F.split("text", " ")).alias("w")))
)
op("arr_filter_transform", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS n FROM embeddings")(lambda t: t.embeddings.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("n")))
op("arr_zip_dot", "SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]), 5) AS d FROM embeddings")(lambda t: t.embeddings.select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda s, x: s + x), 5).alias("d")))
op("struct_tid", f"SELECT {LINE.format('lineitem')} AS tid FROM lineitem")(lambda t: t.lineitem.select(F.struct(F.expr(LINE_TID).alias("tid")).alias("s")).select("s.tid"))
op("map_rule_counts", f"SELECT o, count(*) AS n FROM {VIO} GROUP BY o")(lambda t: vio(t).groupBy("o").agg(F.map_from_entries(F.collect_list(F.struct("l", F.lit(1)))).alias("m")).select("o", F.size(F.map_keys("m")).cast("long").alias("n")))
op("json_extract_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(lambda t: t.events.select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
op("json_violation", "SELECT s_suppkey, json_extract_string(to_json({'n': s_nationkey}), '$.n') AS n FROM supplier")(lambda t: t.supplier.select("s_suppkey", F.get_json_object(F.to_json(F.struct(F.col("s_nationkey").alias("n"))), "$.n").alias("n")))

# subqueries
_sub = {
    "sub_exists": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')",
    "sub_not_in": "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)",
    "sub_scalar": "SELECT s_suppkey FROM supplier WHERE s_acctbal > (SELECT avg(s_acctbal) FROM supplier)",
    "sub_correlated": "SELECT s_suppkey FROM supplier s WHERE s_acctbal = (SELECT max(s_acctbal) FROM supplier x WHERE x.s_nationkey = s.s_nationkey)",
    "sub_cte": "WITH late AS (SELECT o_orderkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderdate > l_shipdate) SELECT o_orderkey, count(*) AS n FROM late GROUP BY o_orderkey",
}
for _k, _q in _sub.items():

    def _run(t, q=_q):
        import re

        frames = {r: getattr(t, r) for r in ("customer", "orders", "lineitem", "supplier") if re.search(rf"\b(?:FROM|JOIN) {r}\b", q)}
        return t._spark.sql(re.sub(r"\b(FROM|JOIN) (customer|orders|lineitem|supplier)\b", r"\1 {\2}", q), **frames)

    op(_k, _q)(_run)


# user functions
@op("udf_pandas_model", "SELECT o_orderkey FROM orders WHERE length(o_orderpriority) % 2 = 0")
def _user(t):
    from ..functions.models import UserModel

    same = UserModel(lambda a, b: len(a) % 2 == b)
    return t.orders.where(same.column(None, [F.col("o_orderpriority")], [F.lit(0)])).select("o_orderkey")


@op("udf_scalar", "SELECT n_nationkey, upper(n_name) AS u FROM nation")
def _udf(t):
    return t.nation.select("n_nationkey", F.udf(lambda s: s.upper() if s else s, "string")("n_name").alias("u"))


@op("map_in_pandas", "SELECT s_suppkey, s_acctbal < 0 AS bad FROM supplier")
def _map(t):
    def run(parts):
        for p in parts:
            yield p[["s_suppkey"]].assign(bad=p.s_acctbal < 0)

    return t.supplier.mapInPandas(run, "s_suppkey long, bad boolean")


@op("cogroup_units", "SELECT n_nationkey AS k, (SELECT count(*) FROM supplier WHERE s_nationkey = n_nationkey) * (SELECT count(*) FROM customer WHERE c_nationkey = n_nationkey) AS load FROM nation")
def _cogroup(t):
    import pandas as pd

    def run(key, a, b):
        return pd.DataFrame({"k": [key[0]], "load": [len(a) * len(b)]})

    s, c = t.supplier.select(F.col("s_nationkey").alias("k")), t.customer.select(F.col("c_nationkey").alias("k"))
    got = s.groupBy("k").cogroup(c.groupBy("k")).applyInPandas(run, "k int, load long")
    return t.nation.select(F.col("n_nationkey").alias("k")).join(got, "k", "left").select("k", F.coalesce("load", F.lit(0)).alias("load"))


@op("udtf_cells", "SELECT s_suppkey, unnest(range(1, 4)) AS cell FROM supplier")
def _udtf(t):
    @F.udtf(returnType="cell: bigint")
    class Cells:
        def eval(self, n: int):
            for i in range(1, n + 1):
                yield (i,)

    t._spark.udtf.register("quarrel_cells", Cells)
    return t._spark.sql("SELECT s_suppkey, cell FROM {x}, LATERAL quarrel_cells(3)", x=t.supplier)
