"""Surrounding batch operators: (function of (spark, sf_dir), equivalent SQL), by query name."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.udfs import cells_udtf
from ..sources.relations import table as t
from ..sources.store import new_path

c = F.col
OPS: dict[str, tuple] = {}


def op(sql: str | None):
    def add(fn):
        OPS[fn.__name__] = (fn, sql)
        return fn

    return add


def r6(x):
    return F.round(x, 6)


@op("SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity >= 49")
def op_scan_parquet(spark: SparkSession, d: str) -> DataFrame:
    return t(spark, d, "lineitem").where("l_quantity >= 49").select("l_orderkey", "l_linenumber", "l_quantity")


def _roundtrip(spark, df, kind, **options):
    path = new_path(spark, kind)
    df.write.options(**options).format(kind).save(path)
    return spark.read.schema(df.schema).options(**options).format(kind).load(path)


@op("SELECT event_id, event_type, round(value, 6) AS value FROM events")
def op_scan_csv_roundtrip(spark, d):
    df = _roundtrip(spark, t(spark, d, "events").select("event_id", "event_type", "value"), "csv", header=True)
    return df.withColumn("value", r6("value"))


@op("SELECT event_id, user_id, round(value, 6) AS value FROM events")
def op_scan_json_roundtrip(spark, d):
    return _roundtrip(spark, t(spark, d, "events").select("event_id", "user_id", "value"), "json").withColumn("value", r6("value"))


@op("SELECT o_orderkey, o_orderstatus FROM orders")
def op_scan_orc_roundtrip(spark, d):
    return _roundtrip(spark, t(spark, d, "orders").select("o_orderkey", "o_orderstatus"), "orc")


@op("SELECT n_name AS value FROM nation")
def op_scan_text_roundtrip(spark, d):
    return _roundtrip(spark, t(spark, d, "nation").select(c("n_name").alias("value")), "text")


@op("SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 6) AS qty FROM lineitem WHERE l_returnflag = 'R' GROUP BY l_returnflag")
def op_sink_partitioned(spark, d):
    path = new_path(spark, "parts")
    t(spark, d, "lineitem").select("l_returnflag", "l_quantity").write.partitionBy("l_returnflag").parquet(path)
    return spark.read.parquet(path).where("l_returnflag = 'R'").groupBy("l_returnflag").agg(F.count("*").alias("n"), r6(F.sum("l_quantity")).alias("qty"))


@op("SELECT o_custkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey")
def op_sink_bucketed(spark, d):
    names = []
    for table_, key in (("orders", "o_custkey"), ("customer", "c_custkey")):
        path = new_path(spark, "bucketed")
        name = path.rsplit("/", 1)[1].replace("-", "_")
        t(spark, d, table_).select(key).write.bucketBy(8, key).sortBy(key).option("path", path).saveAsTable(name)
        names.append(name)
    a, b = (spark.table(n) for n in names)
    return a.join(b.hint("merge"), c("o_custkey") == c("c_custkey")).groupBy("o_custkey").agg(F.count("*").alias("n"))


@op("SELECT i AS id, i * i AS square, count(l_orderkey) AS n FROM range(1, 101) AS r(i) LEFT JOIN lineitem ON l_quantity = i GROUP BY i")
def op_range_source(spark, d):
    """A range as a source: how many lines have each quantity of it (none: 0)."""
    lines = t(spark, d, "lineitem").groupBy(c("l_quantity").alias("q")).agg(F.count("l_orderkey").alias("k"))
    return spark.range(1, 101).join(lines, c("q") == c("id"), "left").select("id", (c("id") * c("id")).alias("square"), F.coalesce("k", F.lit(0)).alias("n"))


@op("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 6) AS net, round(l_extendedprice * (1 - l_discount) * (1 + l_tax), 8) AS gross FROM lineitem")
def op_project(spark, d):
    net = c("l_extendedprice") * (1 - c("l_discount"))
    return t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(net, 6).alias("net"), F.round(net * (1 + c("l_tax")), 8).alias("gross"))


@op("SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice BETWEEN 100000 AND 200000")
def op_filter_range(spark, d):
    return t(spark, d, "orders").where(c("o_totalprice").between(100000, 200000)).select("o_orderkey", "o_totalprice")


@op("SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderstatus IN ('F', 'P') AND o_orderpriority IS NOT NULL AND NOT isnan(o_totalprice)")
def op_filter_in_null(spark, d):
    return t(spark, d, "orders").where(c("o_orderstatus").isin("F", "P") & c("o_orderpriority").isNotNull() & ~F.isnan("o_totalprice")).select("o_orderkey", "o_orderpriority")


@op("SELECT o_orderkey, CASE WHEN o_totalprice >= 300000 THEN 'high' WHEN o_totalprice >= 100000 THEN 'mid' ELSE 'low' END AS band, coalesce(nullif(o_orderstatus, 'O'), 'open') AS status FROM orders")
def op_case_when(spark, d):
    band = F.when(c("o_totalprice") >= 300000, "high").when(c("o_totalprice") >= 100000, "mid").otherwise("low")
    return t(spark, d, "orders").select("o_orderkey", band.alias("band"), F.coalesce(F.nullif("o_orderstatus", F.lit("O")), F.lit("open")).alias("status"))


def _oc(spark, d):
    return t(spark, d, "orders").select("o_orderkey", "o_custkey"), t(spark, d, "customer").select("c_custkey", "c_mktsegment")



def oc():
    return c("o_custkey") == c("c_custkey")


JOINED = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"


@op("SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def op_join_broadcast(spark, d):
    return t(spark, d, "nation").join(F.broadcast(t(spark, d, "region")), c("n_regionkey") == c("r_regionkey")).select("n_name", "r_name")  # 5 regions


@op(JOINED)
def op_join_merge(spark, d):
    a, b = _oc(spark, d)
    return a.join(b.hint("merge"), oc()).select("o_orderkey", "c_mktsegment")


@op(JOINED)
def op_join_shuffle_hash(spark, d):
    a, b = _oc(spark, d)
    return a.join(b.hint("shuffle_hash"), oc()).select("o_orderkey", "c_mktsegment")


@op("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def op_join_left(spark, d):
    a, b = _oc(spark, d)
    return b.join(a, oc(), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@op("SELECT c_custkey, o_orderkey FROM (SELECT * FROM orders WHERE o_totalprice > 400000) o RIGHT JOIN customer ON o_custkey = c_custkey")
def op_join_right(spark, d):
    return t(spark, d, "orders").where("o_totalprice > 400000").join(t(spark, d, "customer"), oc(), "right").select("c_custkey", "o_orderkey")


@op("SELECT a.c_nationkey AS cn, b.s_nationkey AS sn, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey, count(*) AS n FROM customer WHERE c_nationkey < 20 GROUP BY 1) a FULL JOIN (SELECT s_nationkey, count(*) AS n FROM supplier WHERE s_nationkey > 3 GROUP BY 1) b ON a.c_nationkey = b.s_nationkey")
def op_join_full(spark, d):
    a = t(spark, d, "customer").where("c_nationkey < 20").groupBy(c("c_nationkey").alias("cn")).agg(F.count("*").alias("customers"))
    b = t(spark, d, "supplier").where("s_nationkey > 3").groupBy(c("s_nationkey").alias("sn")).agg(F.count("*").alias("suppliers"))
    return a.join(b, c("cn") == c("sn"), "full").select("cn", "sn", "customers", "suppliers")


@op("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def op_join_semi(spark, d):
    return t(spark, d, "customer").join(t(spark, d, "orders").where("o_totalprice > 300000"), oc(), "left_semi").select("c_custkey")


@op("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def op_join_anti(spark, d):
    return t(spark, d, "customer").join(t(spark, d, "orders").where("o_totalprice > 300000"), oc(), "left_anti").select("c_custkey")


@op("SELECT n_name, r_name FROM nation CROSS JOIN region")
def op_join_cross(spark, d):
    return t(spark, d, "nation").select("n_name").crossJoin(t(spark, d, "region").select("r_name"))


@op("SELECT a.n_name AS left_name, b.n_name AS right_name FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def op_join_self(spark, d):
    n = t(spark, d, "nation")
    a, b = n.alias("a"), n.alias("b")
    return a.join(b, (c("a.n_regionkey") == c("b.n_regionkey")) & (c("a.n_nationkey") < c("b.n_nationkey"))).select(c("a.n_name").alias("left_name"), c("b.n_name").alias("right_name"))


@op("SELECT a.n_nationkey, count(*) AS below FROM nation a JOIN nation b ON b.n_name < a.n_name GROUP BY a.n_nationkey")
def op_join_theta(spark, d):
    n = t(spark, d, "nation")
    return n.alias("a").join(n.alias("b"), c("b.n_name") < c("a.n_name")).groupBy(c("a.n_nationkey").alias("n_nationkey")).agg(F.count("*").alias("below"))


@op("SELECT b AS band, count(*) AS n FROM orders JOIN (SELECT i AS b, i * 50000 AS lo, (i + 1) * 50000 AS hi FROM range(0, 12) AS r(i)) ON o_totalprice >= lo AND o_totalprice < hi GROUP BY b")
def op_join_range(spark, d):
    """Range join by the bin of the range key: an equi-join, not a nested loop."""
    bands = spark.range(12).select(c("id").alias("band"), (c("id") * 50000).alias("lo"), ((c("id") + 1) * 50000).alias("hi"))
    o = t(spark, d, "orders").select("o_totalprice", F.floor(c("o_totalprice") / 50000).alias("bin"))
    return o.join(bands, (c("bin") == c("band")) & (c("o_totalprice") >= c("lo")) & (c("o_totalprice") < c("hi"))).groupBy("band").agg(F.count("*").alias("n"))


@op("SELECT o.day AS order_day, sum(l.n) AS shipped FROM (SELECT DISTINCT date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS day FROM orders) o JOIN (SELECT date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE)) AS day, count(*) AS n FROM lineitem GROUP BY 1) l ON l.day >= o.day AND l.day < o.day + 7 GROUP BY 1")
def op_join_interval(spark, d):
    """Interval join by buckets of a week: each order day goes to the one or two weeks it may meet."""
    epoch = F.lit("1970-01-01").cast("date")
    o = t(spark, d, "orders").select(F.datediff("o_orderdate", epoch).alias("order_day")).distinct().withColumn("week", F.explode(F.array_distinct(F.array(F.floor(c("order_day") / 7), F.floor((c("order_day") + 6) / 7)))))
    li = t(spark, d, "lineitem").groupBy(F.datediff("l_shipdate", epoch).alias("day")).agg(F.count("*").alias("n")).withColumn("week", F.floor(c("day") / 7))
    return o.join(li, "week").where((c("day") >= c("order_day")) & (c("day") < c("order_day") + 7)).groupBy("order_day").agg(F.sum("n").alias("shipped"))


@op("SELECT e.event_id, max(p.event_id) AS last_purchase FROM events e JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND p.event_id <= e.event_id GROUP BY e.event_id")
def op_join_asof(spark, d):
    """As-of join by one window over the user's events: no pair is built."""
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    e = t(spark, d, "events").select("user_id", "event_id", F.last(F.when(c("event_type") == "purchase", c("event_id")), True).over(w).alias("last_purchase"))
    return e.where("last_purchase IS NOT NULL").select("event_id", "last_purchase")


@op("SELECT r_name, n_name FROM (SELECT r_name, n_name, row_number() OVER (PARTITION BY r_regionkey ORDER BY n_name) AS i FROM region JOIN nation ON n_regionkey = r_regionkey) WHERE i <= 2")
def op_join_lateral(spark, d):
    t(spark, d, "region").createOrReplaceTempView("rv_region")
    t(spark, d, "nation").createOrReplaceTempView("rv_nation")
    return spark.sql("SELECT r_name, x.n_name FROM rv_region, LATERAL (SELECT n_name FROM rv_nation WHERE n_regionkey = r_regionkey ORDER BY n_name LIMIT 2) x")


@op("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 4) AS qty, round(avg(l_extendedprice), 4) AS price, min(l_discount) AS lo, max(l_discount) AS hi FROM lineitem GROUP BY 1, 2")
def op_agg_basic(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 4).alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("price"), F.min("l_discount").alias("lo"), F.max("l_discount").alias("hi"))


@op("SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
def op_agg_distinct(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("suppliers"), F.countDistinct("l_partkey").alias("parts"))


@op("SELECT event_type, count(*) FILTER (WHERE value > 50) AS big, round(coalesce(sum(value) FILTER (WHERE value <= 50), 0), 4) AS small_sum FROM events GROUP BY 1")
def op_agg_filtered(spark, d):
    t(spark, d, "events").createOrReplaceTempView("rv_events")
    return spark.sql("SELECT event_type, count(*) FILTER (WHERE value > 50) AS big, round(coalesce(sum(value) FILTER (WHERE value <= 50), 0), 4) AS small_sum FROM rv_events GROUP BY 1")


@op("SELECT o_orderstatus, arg_max(o_orderkey, o_totalprice) AS dearest, arg_min(o_orderkey, o_totalprice) AS cheapest FROM orders GROUP BY 1")
def op_agg_max_by(spark, d):
    return t(spark, d, "orders").groupBy("o_orderstatus").agg(F.max_by("o_orderkey", "o_totalprice").alias("dearest"), F.min_by("o_orderkey", "o_totalprice").alias("cheapest"))


GROUPED = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY "


@op(GROUPED + "ROLLUP (l_returnflag, l_linestatus)")
def op_agg_rollup(spark, d):
    return t(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@op(GROUPED + "CUBE (l_returnflag, l_linestatus)")
def op_agg_cube(spark, d):
    return t(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@op(GROUPED + "GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def op_agg_grouping_sets(spark, d):
    li = t(spark, d, "lineitem")
    return li.groupingSets([[li.l_returnflag], [li.l_linestatus], []], li.l_returnflag, li.l_linestatus).agg(F.count("*").alias("n"))


@op("SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS F, count(*) FILTER (WHERE l_linestatus = 'O') AS O FROM lineitem GROUP BY 1")
def op_agg_pivot(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).fillna(0)


@op("SELECT p_partkey, 'p_size' AS attr, CAST(p_size AS DOUBLE) AS x FROM part UNION ALL SELECT p_partkey, 'p_retailprice', p_retailprice FROM part")
def op_agg_unpivot(spark, d):
    return t(spark, d, "part").select("p_partkey", c("p_size").cast("double").alias("p_size"), "p_retailprice").unpivot("p_partkey", ["p_size", "p_retailprice"], "attr", "x")


@op("SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) AS p50, round(quantile_cont(l_extendedprice, 0.9), 4) AS p90 FROM lineitem GROUP BY 1")
def op_agg_quantiles(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.5), 4).alias("p50"), F.round(F.percentile("l_extendedprice", 0.9), 4).alias("p90"))


@op("SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) >= 15")
def op_agg_having(spark, d):
    return t(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 15")


@op("SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers, round(quantile_cont(l_extendedprice, 0.5), 2) AS median, round(quantile_cont(l_extendedprice, 0.9), 2) AS p90, true AS parts_near, true AS suppliers_near, true AS median_near, true AS p90_near FROM lineitem")
def op_agg_approx(spark, d):
    """Sketches of bounded state beside the exact figures: is each within its error (counts 10 %, ranks 3 %)?"""
    rows = t(spark, d, "lineitem")
    rough = approximations(rows).select("parts", "suppliers", "median", "p90")
    below = lambda x: F.avg((c("l_extendedprice") <= x).cast("double"))
    found = rows.crossJoin(F.broadcast(rough)).agg(F.countDistinct("l_partkey").alias("p"), F.countDistinct("l_suppkey").alias("s"), F.percentile("l_extendedprice", F.array(F.lit(0.5), F.lit(0.9))).alias("q"), F.first("parts").alias("ap"), F.first("suppliers").alias("as"), below(c("median")).alias("m"), below(c("p90")).alias("n"))
    near = lambda a, b: F.abs(a - b) <= 0.1 * b
    return found.select(c("p").alias("parts"), c("s").alias("suppliers"), F.round(c("q")[0], 2).alias("median"), F.round(c("q")[1], 2).alias("p90"), near(c("ap"), c("p")).alias("parts_near"), near(c("as"), c("s")).alias("suppliers_near"), (F.abs(c("m") - 0.5) <= 0.03).alias("median_near"), (F.abs(c("n") - 0.9) <= 0.03).alias("p90_near"))


def approximations(rows):
    """One row of approximate aggregates of lineitem."""
    return rows.agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_extendedprice", 0.5, 1000).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("suppliers"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("l_extendedprice"), F.lit(0.9)).alias("p90"), F.length(F.hex(F.count_min_sketch("l_partkey", F.lit(0.01), F.lit(0.95), F.lit(7)))).alias("cms_bytes"), F.size(F.histogram_numeric("l_quantity", F.lit(10))).alias("cells"))


EV = "events"

def by_user():
    return Window.partitionBy("user_id").orderBy("event_id")


@op("SELECT event_id, row_number() OVER w AS rn, rank() OVER (PARTITION BY user_id ORDER BY event_type) AS rk, dense_rank() OVER (PARTITION BY user_id ORDER BY event_type) AS dr FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def op_win_rank(spark, d):
    kind = Window.partitionBy("user_id").orderBy("event_type")
    return t(spark, d, EV).select("event_id", F.row_number().over(by_user()).cast("long").alias("rn"), F.rank().over(kind).cast("long").alias("rk"), F.dense_rank().over(kind).cast("long").alias("dr"))


@op("SELECT event_id, CAST(ntile(4) OVER (PARTITION BY event_type ORDER BY value, event_id) AS BIGINT) AS bucket FROM events")
def op_win_ntile(spark, d):
    return t(spark, d, EV).select("event_id", F.ntile(4).over(Window.partitionBy("event_type").orderBy("value", "event_id")).cast("long").alias("bucket"))


@op("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def op_win_lag_lead(spark, d):
    return t(spark, d, EV).select("event_id", F.lag("event_id").over(by_user()).alias("before"), F.lead("event_id").over(by_user()).alias("after"))


@op("SELECT o_orderkey, list_sort(list(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey), 'DESC')[3] AS kth FROM orders")
def op_win_running_kth(spark, d):
    """Third best price so far of each customer."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return t(spark, d, "orders").select("o_orderkey", F.get(F.sort_array(F.collect_list("o_totalprice").over(w), False), F.lit(2)).alias("kth"))


@op("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS s3 FROM events")
def op_win_rows_frame(spark, d):
    return t(spark, d, EV).select("event_id", r6(F.sum("value").over(by_user().rowsBetween(-2, 0))).alias("s3"))


@op("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS n FROM events")
def op_win_range_frame(spark, d):
    return t(spark, d, EV).select("event_id", F.count("*").over(by_user().rangeBetween(-500, 0)).alias("n"))


@op("SELECT event_id, first_value(event_id) OVER w AS first_id, last_value(event_id) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def op_win_first_last(spark, d):
    whole = by_user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t(spark, d, EV).select("event_id", F.first("event_id").over(by_user()).alias("first_id"), F.last("event_id").over(whole).alias("last_id"))


@op("SELECT o_orderkey, round(percent_rank() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice), 6) AS pr FROM orders")
def op_win_percent_rank(spark, d):
    return t(spark, d, "orders").select("o_orderkey", r6(F.percent_rank().over(Window.partitionBy("o_orderstatus").orderBy("o_totalprice"))).alias("pr"))


@op("SELECT o_orderkey, round(cume_dist() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice), 6) AS cd FROM orders")
def op_win_cume_dist(spark, d):
    return t(spark, d, "orders").select("o_orderkey", r6(F.cume_dist().over(Window.partitionBy("o_orderstatus").orderBy("o_totalprice"))).alias("cd"))


@op("SELECT o_orderkey, o_orderstatus, o_totalprice FROM orders ORDER BY o_orderstatus, o_totalprice DESC NULLS LAST, o_orderkey")
def op_sort_multi(spark, d):
    return t(spark, d, "orders").select("o_orderkey", "o_orderstatus", "o_totalprice").orderBy("o_orderstatus", c("o_totalprice").desc_nulls_last(), "o_orderkey")


@op("SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 50 OFFSET 25")
def op_limit_offset(spark, d):
    return t(spark, d, "orders").select("o_orderkey").orderBy("o_orderkey").offset(25).limit(50)


@op("SELECT o_orderpriority, o_orderkey, i AS rank FROM (SELECT o_orderpriority, o_orderkey, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS i FROM orders) WHERE i <= 5")
def op_topk_per_key(spark, d):
    w = Window.partitionBy("o_orderpriority").orderBy(c("o_totalprice").desc(), "o_orderkey")
    return t(spark, d, "orders").select("o_orderpriority", "o_orderkey", F.row_number().over(w).cast("long").alias("rank")).where("rank <= 5")


HEADS = "WITH a AS (SELECT o_custkey AS k FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 200), b AS (SELECT o_custkey AS k FROM orders ORDER BY o_orderdate DESC, o_orderkey LIMIT 200) "


def _heads(spark, d):
    o = t(spark, d, "orders")
    return tuple(o.orderBy(c(x).desc(), "o_orderkey").limit(200).select(c("o_custkey").alias("k")) for x in ("o_totalprice", "o_orderdate"))


def _setop(name, sql, fn):
    def run(spark, d):
        a, b = _heads(spark, d)
        return fn(a, b)

    run.__name__ = name
    OPS[name] = (run, HEADS + sql)


_setop("op_union", "SELECT k FROM a UNION ALL SELECT k FROM b", lambda a, b: a.union(b))
_setop("op_union_by_name", "SELECT k, 1 AS side FROM a UNION ALL SELECT k, 2 AS side FROM b", lambda a, b: a.withColumn("side", F.lit(1)).unionByName(b.select(F.lit(2).alias("side"), "k")))
_setop("op_intersect", "SELECT k FROM a INTERSECT SELECT k FROM b", lambda a, b: a.intersect(b))
_setop("op_intersect_all", "SELECT k FROM a INTERSECT ALL SELECT k FROM b", lambda a, b: a.intersectAll(b))
_setop("op_except", "SELECT k FROM a EXCEPT SELECT k FROM b", lambda a, b: a.subtract(b))
_setop("op_except_all", "SELECT k FROM a EXCEPT ALL SELECT k FROM b", lambda a, b: a.exceptAll(b))
_setop("op_distinct", "SELECT DISTINCT k FROM a", lambda a, b: a.distinct())


@op("SELECT p_partkey, upper(p_brand) AS brand, length(p_name) AS n, substr(p_name, 1, 5) AS head, concat(p_brand, '/', p_type) AS both, replace(p_type, ' ', '_') AS kind FROM part")
def op_str(spark, d):
    return t(spark, d, "part").select("p_partkey", F.upper("p_brand").alias("brand"), F.length("p_name").cast("long").alias("n"), F.substring("p_name", 1, 5).alias("head"), F.concat("p_brand", F.lit("/"), "p_type").alias("both"), F.replace("p_type", F.lit(" "), F.lit("_")).alias("kind"))


@op(r"SELECT doc_id, len(regexp_extract_all(text, '[A-Z]')) AS upper_n, sha256(regexp_replace(text, '[aeiou]', '*', 'g')) AS masked, regexp_matches(text, 'License') AS licensed FROM documents")
def op_regex(spark, d):
    return t(spark, d, "documents").select("doc_id", F.regexp_count("text", F.lit("[A-Z]")).cast("long").alias("upper_n"), F.sha2(F.regexp_replace("text", "[aeiou]", "*"), 256).alias("masked"), c("text").rlike("License").alias("licensed"))


@op("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month_start FROM orders")
def op_date(spark, d):
    o = c("o_orderdate")
    return t(spark, d, "orders").select("o_orderkey", F.year(o).cast("long").alias("y"), F.month(o).cast("long").alias("m"), F.datediff(o, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.date_trunc("month", o), "yyyy-MM-dd").alias("month_start"))


@op("SELECT o_orderkey, round(sqrt(o_totalprice), 6) AS root, round(ln(o_totalprice), 6) AS log_e, floor(o_totalprice / 1000) AS k, round(log2(o_totalprice), 6) AS log_2, abs(o_totalprice - 150000) AS off FROM orders")
def op_math(spark, d):
    p = c("o_totalprice")
    return t(spark, d, "orders").select("o_orderkey", r6(F.sqrt(p)).alias("root"), r6(F.ln(p)).alias("log_e"), F.floor(p / 1000).cast("double").alias("k"), r6(F.log2(p)).alias("log_2"), F.abs(p - 150000).alias("off"))


@op("SELECT vec_id, len(embedding) AS n, round(CAST(list_max(embedding) AS DOUBLE), 5) AS top, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(CAST(embedding[3] AS DOUBLE), 5) AS third FROM embeddings")
def op_array(spark, d):
    e = c("embedding")
    return t(spark, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("n"), F.round(F.array_max(e).cast("double"), 5).alias("top"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"), F.round(F.get(e, F.lit(2)).cast("double"), 5).alias("third"))


@op("SELECT p_partkey, p_size * 2 AS twice, 2 AS entries FROM part")
def op_map(spark, d):
    m = F.map_from_arrays(F.array(F.lit("size"), F.lit("retail")), F.array(c("p_size").cast("double"), c("p_retailprice")))
    return t(spark, d, "part").select("p_partkey", (F.element_at(F.transform_values(m, lambda k, v: v * 2), "size").cast("int")).alias("twice"), F.size(F.map_entries(m)).alias("entries"))


@op("SELECT n_name AS name, n_regionkey AS region FROM nation")
def op_struct(spark, d):
    return t(spark, d, "nation").select(F.struct(c("n_name").alias("name"), c("n_regionkey").alias("region")).alias("s")).select("s.*")


@op("SELECT event_id, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k FROM events")
def op_json(spark, d):
    return t(spark, d, EV).select("event_id", F.from_json("props", "k double")["k"].alias("k"))


@op("SELECT o_orderkey, CAST(o_totalprice AS BIGINT) AS whole, CAST(o_orderkey AS VARCHAR) AS s, CAST(o_custkey AS DOUBLE) AS d FROM orders")
def op_cast(spark, d):
    return t(spark, d, "orders").select("o_orderkey", F.rint("o_totalprice").cast("long").alias("whole"), c("o_orderkey").cast("string").alias("s"), c("o_custkey").cast("double").alias("d"))


@op("WITH big AS (SELECT o_custkey, max(o_totalprice) AS top FROM orders GROUP BY 1) SELECT c_custkey, top FROM customer JOIN big ON o_custkey = c_custkey WHERE top > 350000")
def op_cte_subquery(spark, d):
    big = t(spark, d, "orders").groupBy("o_custkey").agg(F.max("o_totalprice").alias("top"))
    return t(spark, d, "customer").join(big, oc()).where("top > 350000").select("c_custkey", "top")


@op("SELECT s_suppkey FROM supplier WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_suppkey = s_suppkey AND l_discount > 0.09)")
def op_exists(spark, d):
    t(spark, d, "supplier").createOrReplaceTempView("rv_supplier")
    t(spark, d, "lineitem").createOrReplaceTempView("rv_lineitem")
    return spark.sql("SELECT s_suppkey FROM rv_supplier WHERE EXISTS (SELECT 1 FROM rv_lineitem WHERE l_suppkey = s_suppkey AND l_discount > 0.09)")


@op("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)")
def op_scalar_subquery(spark, d):
    t(spark, d, "orders").createOrReplaceTempView("rv_orders")
    return spark.sql("SELECT o_orderkey FROM rv_orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM rv_orders)")


@op("SELECT doc_id FROM documents WHERE doc_id * 2654435761 % 1000 < 100")
def op_sample_by_hash(spark, d):
    """A sample that every engine repeats: by a multiplicative hash of the key."""
    return t(spark, d, "documents").where("doc_id * 2654435761 % 1000 < 100").select("doc_id")


@op("SELECT l_returnflag, round(sum(3 * l_quantity + 2 * l_tax), 4) AS s FROM lineitem GROUP BY 1")
def op_pandas_udf(spark, d):
    """A demonstration of the vectorised Python path; the same sum as an expression stays in the JVM (op_math)."""
    @F.pandas_udf("double")
    def score(q: pd.Series, x: pd.Series) -> pd.Series:
        return 3 * q + 2 * x

    return t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.sum(score("l_quantity", "l_tax")), 4).alias("s"))


@op("SELECT o_orderpriority, list(o_orderkey ORDER BY o_totalprice DESC, o_orderkey)[1:3] AS best FROM orders GROUP BY 1")
def op_udaf_topk(spark, d):
    """Top k of each group as one array: ranks are limited before the shuffle (a group limit in each task), so what is
    gathered is k rows a group."""
    w = Window.partitionBy("o_orderpriority").orderBy(c("o_totalprice").desc(), "o_orderkey")
    best = t(spark, d, "orders").select("o_orderpriority", "o_orderkey", F.row_number().over(w).alias("i")).where("i <= 3")
    return best.groupBy("o_orderpriority").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "o_orderkey"))), lambda x: x["o_orderkey"]).alias("best"))


@op("WITH q AS (SELECT quantile_cont(o_totalprice, [0.0, 0.25, 0.5, 0.75, 1.0]) AS b FROM orders) SELECT i AS cell, round(b[i + 1], 6) AS lo, round(b[i + 2], 6) AS hi, 0.25 AS mass FROM q, range(0, 4) AS r(i)")
def op_udtf_hist_cells(spark, d):
    """Cells of an equi-depth histogram of order prices, by a table function called for each row of bounds."""
    bounds = t(spark, d, "orders").agg(F.percentile("o_totalprice", F.array(*[F.lit(x / 4) for x in range(5)])).alias("b"))
    spark.udtf.register("rv_cells", cells_udtf())
    bounds.createOrReplaceTempView("rv_bounds")
    return spark.sql("SELECT cell, round(lo, 6) AS lo, round(hi, 6) AS hi, mass FROM rv_bounds, LATERAL rv_cells(b)")


@op("SELECT o_orderpriority AS grp, i AS rank, tid, round(s, 6) AS score FROM (SELECT o_orderpriority, o_orderkey AS tid, o_totalprice * CAST(2.0 AS DOUBLE) AS s, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS i FROM orders) WHERE i <= 10")
def topk_per_group(spark, d):
    s = (c("o_totalprice") * F.lit(2.0)).alias("score")
    w = Window.partitionBy("grp").orderBy(c("score").desc(), "tid")
    return t(spark, d, "orders").select(c("o_orderpriority").alias("grp"), c("o_orderkey").alias("tid"), s).withColumn("rank", F.row_number().over(w).cast("long")).where("rank <= 10").withColumn("score", r6("score"))


__all__ = ["OPS"]
