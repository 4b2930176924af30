"""The relations of the workloads, on the given tables; each has the same definition in SQL for the oracles."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scores import COLUMNS, uniform_expr, uniform_sql, zipf_expr, zipf_sql
from ..model import Relation
from .ingest import as_relation
from .store import block_rows, kept

#: The ten rows of the worked example (tid, x1, x2, x3).
EXAMPLE = ((1, 82, 1, 59), (2, 53, 19, 83), (3, 29, 1, 2), (4, 80, 22, 90), (5, 28, 8, 87), (6, 12, 55, 82), (7, 16, 99, 42), (8, 18, 42, 67), (9, 42, 1, 23), (10, 23, 21, 88))
_cache: dict = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def day(c: str):
    return F.datediff(F.col(c), F.lit("1970-01-01").cast("date"))


def day_sql(c: str) -> str:
    return f"date_diff('day', DATE '1970-01-01', CAST({c} AS DATE))"


LINE_ORDER = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_extendedprice"


def lines(spark, sf_dir) -> DataFrame:
    """lineitem with its row number as tid. The number needs one order over the whole table: range partitions are
    numbered from the counts of the ones before, no single task sees all rows."""
    key = ("lines", spark.sparkContext.applicationId, sf_dir)
    if key not in _cache:
        cols = [c.strip() for c in LINE_ORDER.split(",")]
        df = table(spark, sf_dir, "lineitem")
        n = df.count()  # from the footers
        df = df.repartitionByRange(max(8, -(-n // block_rows(n))), *cols).sortWithinPartitions(*cols)
        df = kept(df.withColumn("part", F.spark_partition_id()).withColumn("place", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))))
        before = df.groupBy("part").count().withColumn("first", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        _cache[key] = kept(df.join(F.broadcast(before), "part").withColumn("tid", F.col("first") + F.col("place") + 1).drop("part", "place", "first", "count"))
    return _cache[key]


LINES_SQL = f"(SELECT *, row_number() OVER (ORDER BY {LINE_ORDER}) AS tid FROM lineitem)"


def _frame(spark, sf_dir, name):
    """(DataFrame, attributes, tid column) of a named relation."""
    c = F.col
    if name == "orders":
        return table(spark, sf_dir, "orders"), {"price": c("o_totalprice"), "day": day("o_orderdate")}, c("o_orderkey")
    if name == "lineitem":
        return lines(spark, sf_dir), {"price": c("l_extendedprice"), "disc": c("l_discount"), "tax": c("l_tax")}, c("tid")
    if name == "lineitem_qty":
        return lines(spark, sf_dir), {"price": c("l_extendedprice"), "qty": c("l_quantity")}, c("tid")
    if name == "part":
        return table(spark, sf_dir, "part"), {"size": c("p_size"), "retail": c("p_retailprice")}, c("p_partkey")
    if name == "customer":
        return table(spark, sf_dir, "customer"), {"acctbal": c("c_acctbal"), "nation": c("c_nationkey")}, c("c_custkey")
    if name == "events":
        return table(spark, sf_dir, "events"), {"value": c("value"), "ts": F.unix_micros(c("ts").cast("timestamp")), "k": F.get_json_object("props", "$.k").cast("double")}, c("event_id")
    if name == "documents":
        words = F.filter(F.split(F.coalesce("text", F.lit("")), " "), lambda x: x != "")
        return table(spark, sf_dir, "documents"), {"chars": c("n_chars"), "words": F.size(words), "vocab": F.size(F.array_distinct(words))}, c("doc_id")
    if name.startswith("embeddings"):
        m = int(name[10:])
        return table(spark, sf_dir, "embeddings"), {f"x{i + 1}": F.get("embedding", F.lit(i)).cast("double") for i in range(m)}, c("vec_id")
    if name == "labels":
        return table(spark, sf_dir, "labels"), {"quality": c("quality"), "toxic": c("toxic")}, c("doc_id")
    if name == "orders_customer":
        df = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), c("o_custkey") == c("c_custkey"))
        return df, {"price": c("o_totalprice"), "day": day("o_orderdate"), "acctbal": c("c_acctbal")}, c("o_orderkey")
    if name.startswith("uniform"):
        return lines(spark, sf_dir), {f"u{i + 1}": uniform_expr(c("tid"), *COLUMNS[i]) for i in range(int(name[7:]))}, c("tid")
    if name.startswith("zipf"):
        m, z = name[4:].split("_")
        return lines(spark, sf_dir), {f"z{i + 1}": zipf_expr(uniform_expr(c("tid"), *COLUMNS[i]), float(z)) for i in range(int(m))}, c("tid")
    if name.startswith("coupled"):
        first = uniform_expr(c("tid"), *COLUMNS[0])
        gauss = reduce(lambda a, b: a + b, [uniform_expr(c("tid"), 48271 + 262 * i, 101 + i) for i in range(12)]) - F.lit(6.0)
        return lines(spark, sf_dir), {"a": first, "b": first + F.lit(float(name[7:])) * gauss}, c("tid")
    raise KeyError(name)


def relation(spark: SparkSession, sf_dir: str, name: str) -> Relation:
    """A named relation, normalised to the unit box; kept per session and directory."""
    key = (name, spark.sparkContext.applicationId, sf_dir)
    if key not in _cache:
        if name == "example":
            df = spark.createDataFrame([(t, float(a), float(b), float(c)) for t, a, b, c in EXAMPLE], "tid long, x1 double, x2 double, x3 double")
            _cache[key] = as_relation(df, {x: F.col(x) for x in ("x1", "x2", "x3")}, F.col("tid"), name, normalise=False, domains={x: (0.0, 100.0) for x in ("x1", "x2", "x3")})
        else:
            df, attrs, tid = _frame(spark, sf_dir, name)
            _cache[key] = as_relation(df, attrs, tid, name)
    return _cache[key]


def _raw_sql(name: str) -> tuple[str, dict[str, str], str]:
    if name == "orders":
        return "orders", {"price": "o_totalprice", "day": day_sql("o_orderdate")}, "o_orderkey"
    if name == "lineitem":
        return LINES_SQL, {"price": "l_extendedprice", "disc": "l_discount", "tax": "l_tax"}, "tid"
    if name == "lineitem_qty":
        return LINES_SQL, {"price": "l_extendedprice", "qty": "l_quantity"}, "tid"
    if name == "part":
        return "part", {"size": "p_size", "retail": "p_retailprice"}, "p_partkey"
    if name == "customer":
        return "customer", {"acctbal": "c_acctbal", "nation": "c_nationkey"}, "c_custkey"
    if name == "events":
        return "events", {"value": "value", "ts": "epoch_us(ts)", "k": "CAST(json_extract_string(props, '$.k') AS DOUBLE)"}, "event_id"
    if name == "documents":
        words = "list_filter(string_split(coalesce(text, ''), ' '), lambda x: x <> '')"
        return "documents", {"chars": "n_chars", "words": f"len({words})", "vocab": f"len(list_distinct({words}))"}, "doc_id"
    if name.startswith("embeddings"):
        return "embeddings", {f"x{i + 1}": f"embedding[{i + 1}]" for i in range(int(name[10:]))}, "vec_id"
    if name == "labels":
        return "labels", {"quality": "quality", "toxic": "toxic"}, "doc_id"
    if name == "orders_customer":
        return "(SELECT * FROM orders JOIN customer ON o_custkey = c_custkey)", {"price": "o_totalprice", "day": day_sql("o_orderdate"), "acctbal": "c_acctbal"}, "o_orderkey"
    if name.startswith("uniform"):
        return LINES_SQL, {f"u{i + 1}": uniform_sql("tid", *COLUMNS[i]) for i in range(int(name[7:]))}, "tid"
    if name.startswith("zipf"):
        m, z = name[4:].split("_")
        return LINES_SQL, {f"z{i + 1}": zipf_sql(uniform_sql("tid", *COLUMNS[i]), float(z)) for i in range(int(m))}, "tid"
    if name.startswith("coupled"):
        first = uniform_sql("tid", *COLUMNS[0])
        gauss = " + ".join(uniform_sql("tid", 48271 + 262 * i, 101 + i) for i in range(12))
        return LINES_SQL, {"a": first, "b": f"{first} + CAST({float(name[7:])!r} AS DOUBLE) * ({gauss} - CAST(6 AS DOUBLE))"}, "tid"
    raise KeyError(name)


def relation_ctes(name: str) -> tuple[str, tuple[str, ...]]:
    """CTE text defining r(tid, attributes) as `relation` has them, and the attributes."""
    if name == "example":
        rows = ", ".join(f"({t}, {a}.0, {b}.0, {c}.0)" for t, a, b, c in EXAMPLE)
        return f"r AS (SELECT CAST(tid AS BIGINT) AS tid, CAST(x1 AS DOUBLE) AS x1, CAST(x2 AS DOUBLE) AS x2, CAST(x3 AS DOUBLE) AS x3 FROM (VALUES {rows}) AS t(tid, x1, x2, x3))", ("x1", "x2", "x3")
    source, attrs, tid = _raw_sql(name)
    raw = f"SELECT CAST({tid} AS BIGINT) AS tid, " + ", ".join(f"CAST({e} AS DOUBLE) AS {a}" for a, e in attrs.items()) + f" FROM {source}"
    span = "SELECT " + ", ".join(f"min({a}) AS lo_{a}, max({a}) AS hi_{a}" for a in attrs) + " FROM raw"
    unit = ", ".join(f"({a} - lo_{a}) / (hi_{a} - lo_{a}) AS {a}" for a in attrs)
    return f"raw AS MATERIALIZED ({raw}), span AS ({span}), r AS MATERIALIZED (SELECT tid, {unit} FROM raw, span)", tuple(attrs)
