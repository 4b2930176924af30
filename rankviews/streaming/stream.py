"""Streams over events: view upkeep, windowed and keyed ranks. Each query drains its source and returns the result."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import check_monotone
from ..sources.store import drop, new_path

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
TS = "CAST(ts AS TIMESTAMP)"


def source(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """events as a file stream."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """Run until the source is empty; results go to Parquet and never through the driver. Append: a file sink. Update and
    complete: a folder a batch (written anew if a batch is run again); of complete results the last one alone is kept."""
    spark, check = stream.sparkSession, new_path(stream.sparkSession, "stream-state")
    writer, path = stream.writeStream.outputMode(mode).option("checkpointLocation", check).trigger(availableNow=True), new_path(spark, "stream-out")
    if mode == "append":
        writer.format("parquet").option("path", path).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    done: list[int] = []

    def step(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={i}")
        if mode == "complete" and done and done[-1] != i:
            drop(spark, f"{path}/batch={done.pop()}")
        done.append(i)

    writer.foreachBatch(step).start().awaitTermination()
    if not done:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*[f"{path}/batch={i}" for i in sorted(set(done))])


def _upkeep(stream: DataFrame, empty: DataFrame, merge, state_path: str | None) -> DataFrame:
    """Folds a stream into a small table, batch by batch; returns the table after the source is empty.

    The state of batch i is a folder of its own beside the stream's checkpoint, written from batch i - 1's: a batch that
    is run again writes the same folder, and a query started again with the same state_path goes on where it stopped.
    """
    spark = stream.sparkSession
    base, schema = state_path or new_path(spark, "stream-state"), empty.schema
    at = lambda i: f"{base}/state/batch={i}"

    def step(batch: DataFrame, i: int) -> None:
        before = spark.read.schema(schema).parquet(at(i - 1)) if i else empty
        merge(batch, before).coalesce(1).write.mode("overwrite").parquet(at(i))
        if i > 1:
            drop(spark, at(i - 2))

    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    states = spark.read.schema(schema).option("basePath", f"{base}/state").parquet(f"{base}/state/batch=*")
    last = states.withColumn("batch", F.regexp_extract(F.input_file_name(), r"batch=(\d+)", 1).cast("long"))
    return last.join(last.agg(F.max("batch").alias("batch")), "batch").select(*empty.columns)


def maintain_prefix_view(stream: DataFrame, weights: dict[str, float], tid: str, k: int, state_path: str | None = None) -> DataFrame:
    """The best k rows of a growing relation: each batch is merged with the view so far (inserts only: the new top k
    lies in the old one and the batch). Returns (rank, tid, score) after the source is empty."""
    check_monotone(weights)
    score = sum((F.col(a) * F.lit(float(w)) for a, w in weights.items()), F.lit(0.0))

    def merge(batch: DataFrame, before: DataFrame) -> DataFrame:
        rows = batch.select(F.col(tid).alias("tid"), score.alias("score")).unionByName(before).distinct()
        return rows.orderBy(F.col("score").desc(), "tid").limit(k)

    from ..plans.merge import rank_rows

    return rank_rows(_upkeep(stream, stream.sparkSession.createDataFrame([], "tid long, score double"), merge, state_path), k)


def maintain_histogram(stream: DataFrame, column: str, buckets: int, k: int = 1000, state_path: str | None = None) -> DataFrame:
    """(i, bound): equi-depth bounds of a growing column; each batch's quantile sketch is merged into the one so far."""
    def merge(batch: DataFrame, before: DataFrame) -> DataFrame:
        one = batch.agg(F.kll_sketch_agg_double(F.col(column).cast("double"), F.lit(k)).alias("s"))
        return one.unionByName(before).agg(F.kll_merge_agg_double("s", F.lit(k)).alias("s"))

    sketch = _upkeep(stream, stream.sparkSession.createDataFrame([], "s binary"), merge, state_path)
    share = [i / buckets for i in range(buckets + 1)]
    return sketch.select(F.posexplode(F.kll_sketch_get_quantile_double("s", F.array(*map(F.lit, share)))).alias("i", "bound"))


def windowed_topk(stream: DataFrame, length: str, slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """Largest value and its event, and the count, of each window."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    out = stream.withWatermark("ts", watermark).groupBy(w).agg(F.count("*").alias("n"), F.max("value").alias("top"), F.max_by("event_id", F.struct("value", "event_id")).alias("top_id"))
    return out.select(F.unix_micros("window.start").alias("start_us"), "n", F.round("top", 6).alias("top"), "top_id")


def sessions(stream: DataFrame, gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    out = stream.withWatermark("ts", watermark).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))
    return out.select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n")


def keyed_topk(stream: DataFrame, k: int) -> DataFrame:
    """Best k values of each user, kept as bounded state of at most k rows a key: one row (user_id, version, best) for
    each user that a batch touches. The row of the highest version holds (see latest)."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, frames, state: GroupState):
        version, vals, ids = state.get if state.exists else (0, [], [])
        best = list(zip(vals, ids, strict=True))
        for pdf in frames:
            best += list(zip(pdf["value"].tolist(), pdf["event_id"].tolist(), strict=True))
        best = sorted(set(best), key=lambda x: (-x[0], x[1]))[:k]
        state.update((version + 1, [b[0] for b in best], [b[1] for b in best]))
        yield pd.DataFrame({"user_id": [key[0]], "version": [version + 1], "best": [[b[1] for b in best]]})

    rows = stream.select("user_id", "event_id", "value").groupBy("user_id")
    return rows.applyInPandasWithState(step, "user_id long, version long, best array<long>", "version long, vals array<double>, ids array<long>", "update", GroupStateTimeout.NoTimeout)


def latest(rows: DataFrame) -> DataFrame:
    """(user_id, rank, event_id) from the versions that keyed_topk has put out."""
    now = rows.groupBy("user_id").agg(F.max_by("best", "version").alias("best"))
    return now.select("user_id", F.posexplode("best").alias("i", "event_id")).select("user_id", (F.col("i") + 1).cast("long").alias("rank"), "event_id")


def stream_tumbling(spark, d):
    return drained(windowed_topk(source(spark, d), "1 day"), "complete")


def stream_sliding(spark, d):
    return drained(windowed_topk(source(spark, d), "2 days", "1 day"), "complete")


def stream_session(spark, d):
    return drained(sessions(source(spark, d)), "complete")


def stream_watermark_late(spark, d):
    """Append mode: windows that the watermark has passed."""
    return drained(windowed_topk(source(spark, d), "1 day", None, "2 days"), "append")


def stream_dedup(spark, d):
    """First event of each kind of a user, over the whole stream: state of one row a pair. (Repeats within a bounded time
    alone are dropped by dropDuplicatesWithinWatermark.)"""
    return drained(source(spark, d).select("user_id", "event_type").dropDuplicates(), "append")


def stream_prefix_view(spark, d):
    return maintain_prefix_view(source(spark, d), {"value": 1.0}, "event_id", 50).withColumn("score", F.round("score", 6))


def stream_keyed_topk(spark, d):
    return latest(drained(keyed_topk(source(spark, d), 3), "update"))


def stream_histogram(spark, d):
    """Bounds kept up by a stream: is the rank of each within two percent of its place?"""
    bounds = maintain_histogram(source(spark, d), "value", 20)
    values = spark.read.parquet(f"{d}/events.parquet").select("value")
    shares = values.crossJoin(F.broadcast(bounds)).groupBy("i").agg(F.avg((F.col("value") <= F.col("bound")).cast("double")).alias("share"))  # 21 rows a value
    return shares.select("i", (F.abs(F.col("share") - F.col("i") / 20) <= 0.02).alias("near"))


QUERIES = {f.__name__: f for f in (stream_histogram, stream_tumbling, stream_sliding, stream_session, stream_watermark_late, stream_dedup, stream_prefix_view, stream_keyed_topk)}
DAY = 86400000000
SQL = {
    "stream_tumbling": f"SELECT epoch_us(ts) // {DAY} * {DAY} AS start_us, count(*) AS n, round(max(value), 6) AS top, arg_max(event_id, value) AS top_id FROM events GROUP BY 1",
    "stream_sliding": f"SELECT (epoch_us(ts) // {DAY} - i) * {DAY} AS start_us, count(*) AS n, round(max(value), 6) AS top, arg_max(event_id, value) AS top_id FROM events, range(0, 2) AS r(i) GROUP BY 1",
    "stream_watermark_late": f"SELECT start_us, n, top, top_id FROM (SELECT epoch_us(ts) // {DAY} * {DAY} AS start_us, count(*) AS n, round(max(value), 6) AS top, arg_max(event_id, value) AS top_id FROM events GROUP BY 1) AS w, (SELECT max(epoch_us(ts)) // 1000 * 1000 AS last FROM events) AS m WHERE start_us + {DAY} <= last - 2 * {DAY}",
    "stream_histogram": "SELECT i, true AS near FROM range(0, 21) AS x(i)",
    "stream_session": """WITH e AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS first FROM events),
s AS (SELECT user_id, ts, sum(first) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM e)
SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM s GROUP BY user_id, session""",
    "stream_dedup": "SELECT DISTINCT user_id, event_type FROM events",
    "stream_prefix_view": "SELECT row_number() OVER (ORDER BY value DESC, event_id) AS rank, event_id AS tid, round(value, 6) AS score FROM events ORDER BY value DESC, event_id LIMIT 50",
    "stream_keyed_topk": "SELECT user_id, rank, event_id FROM (SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS rank FROM events) WHERE rank <= 3",
}
