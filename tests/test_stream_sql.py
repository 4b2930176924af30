"""Streaming upkeep equals a rebuild; the SQL surface."""

import pytest
from pyspark.sql import functions as F

from helpers import rows_of

from rankviews import registry, sqlface
from rankviews.sources.relations import table
from rankviews.streaming.stream import maintain_prefix_view


def test_upkeep_over_many_batches(spark, sf_dir, tmp_path):
    events = table(spark, sf_dir, "events").select("event_id", "value")
    events.repartition(5, "event_id").write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = maintain_prefix_view(stream, {"value": 2.0}, "event_id", 25).collect()
    want = events.orderBy(F.col("value").desc(), "event_id").limit(25).collect()
    assert [r["tid"] for r in got] == [r["event_id"] for r in want]


def test_rank_sql_shapes(spark, sf_dir):
    cat = registry.catalog(spark, sf_dir, "orders", "ab")
    q = sqlface.parse_rank("SELECT * FROM r WHERE price BETWEEN 0.1 AND 0.9 AND day >= 0.5 ORDER BY 3 * price + day DESC LIMIT 7", cat)
    assert q.weights == {"price": 3.0, "day": 1.0} and q.k == 7 and q.ranges == {"price": (0.1, 0.9), "day": (0.5, 1.0)}
    for bad in ("SELECT * FROM r ORDER BY price LIMIT 3", "SELECT * FROM r ORDER BY sqrt(price) DESC LIMIT 3"):
        with pytest.raises(ValueError):
            sqlface.parse_rank(bad, cat)
    sqlface.register_views(cat)
    assert spark.sql("SELECT count(*) FROM view_catalog").first()[0] == 4
    assert spark.sql("SELECT max(last_rank) FROM view_blocks").first()[0] == cat.relation.n


def several_files(spark, sf_dir, tmp_path):
    """The events in six files, so that a stream of one file a trigger takes six batches."""
    spark.read.parquet(f"{sf_dir}/events.parquet").repartition(6).write.parquet(f"{tmp_path}/events.parquet")
    return str(tmp_path)


@pytest.mark.parametrize("name", ["stream_keyed_topk", "stream_prefix_view", "stream_dedup", "stream_tumbling"])
def test_streams_over_several_batches(spark, sf_dir, duck, tmp_path, name):
    got = registry.queries[name](spark, several_files(spark, sf_dir, tmp_path)).toPandas()
    assert rows_of(got) == rows_of(duck.execute(registry.sql[name]).df())


def test_view_upkeep_goes_on_after_a_restart(spark, sf_dir, tmp_path):
    from rankviews.streaming.stream import source

    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    n = events.count()
    state = f"{tmp_path}/state"
    for part in ("event_id % 2 = 0", "event_id % 2 = 1"):
        events.where(part).coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
        got = maintain_prefix_view(source(spark, str(tmp_path)), {"value": 1.0}, "event_id", 20, state_path=state)
    want = [r["event_id"] for r in events.orderBy(events["value"].desc(), "event_id").limit(20).collect()]
    assert n and [r["tid"] for r in got.orderBy("rank").collect()] == want


def test_sessions_go_on_over_batches(spark, sf_dir, duck, tmp_path):
    """Files in the order of time, so that no row comes after the watermark has passed it."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    lo, hi = events.agg(F.min("event_id"), F.max("event_id")).first()
    cuts = [lo + (hi + 1 - lo) * i // 4 for i in range(5)]
    ordered = events.orderBy("ts").selectExpr("*", "row_number() over (order by ts) as i").cache()
    for a, b in zip(cuts[:-1], cuts[1:]):
        ordered.where((F.col("i") >= a - lo + 1) & (F.col("i") < b - lo + 1)).drop("i").coalesce(1).write.mode("append").parquet(f"{tmp_path}/events.parquet")
    got = registry.queries["stream_session"](spark, str(tmp_path)).toPandas()
    assert rows_of(got) == rows_of(duck.execute(registry.sql["stream_session"]).df())


@pytest.mark.parametrize("name", ["stream_session", "stream_tumbling", "stream_keyed_topk"])
def test_results_of_streams_lie_in_files(spark, sf_dir, tmp_path, name):
    """No sink holds them on the driver."""
    got = registry.queries[name](spark, several_files(spark, sf_dir, tmp_path))
    assert got.inputFiles() and all("/stream-out-" in f for f in got.inputFiles())
