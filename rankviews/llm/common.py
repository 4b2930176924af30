"""Shared helpers of the corpus operators: shared scratch storage, Arrow passes, 64-bit mixing."""

from __future__ import annotations

import ctypes
import gc
import sys
import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Workers need not have the repository on their path: functions of this package travel by value.
cloudpickle.register_pickle_by_value(sys.modules[__name__.rpartition(".")[0]])

BATCH_CONF, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", "4m"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def scratch_root(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or an own one where it is unset and all is one machine."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isEmpty():
            if not spark.sparkContext.master.split("[")[0] == "local":
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="rankviews-"))
            found = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = found.get()
    return base.rstrip("/") + "/rankviews-scratch"


def stored(df: DataFrame) -> DataFrame:
    """Write df to the shared scratch folder and read it back: cuts the lineage and survives lost executors."""
    path = f"{scratch_root(df.sparkSession)}/{uuid.uuid4().hex}"
    with small_batches(df.sparkSession):
        df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def tidy(spark: SparkSession) -> None:
    """Ask for the driver's garbage collection: Spark deletes the shuffle files of plans that nothing refers to."""
    give_back()
    spark.sparkContext._jvm.System.gc()


def forget(*frames: DataFrame) -> None:
    """Delete what `stored` has written for these frames, when all that was made of them is written too."""
    spark = frames[0].sparkSession
    for df in frames:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(df.stored_at)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    tidy(spark)


@contextmanager
def small_batches(spark: SparkSession):
    """Arrow batches of BATCH_BYTES for what runs inside: the usual ones hold 64 MB in the JVM and again in the worker."""
    before = spark.conf.get(BATCH_CONF, None)
    spark.conf.set(BATCH_CONF, BATCH_BYTES)
    try:
        yield
    finally:
        spark.conf.unset(BATCH_CONF) if before is None else spark.conf.set(BATCH_CONF, before)


def clean_scratch(spark: SparkSession) -> None:
    """Delete everything the operators have stored, tables of chunks included; call it when all results are written."""
    for t in spark.catalog.listTables(pattern="rankviews_chunks_*"):
        spark.sql(f"DROP TABLE IF EXISTS {t.name}")
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(scratch_root(spark))
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def as_bytes(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column; null counts as empty."""
    if pa.types.is_null(column.type):
        return [b""] * len(column)
    return [x or b"" for x in column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()]


def slices(column: pa.Array, limit: int = 1 << 20):
    """(from, to) slices of a string column of at most about limit bytes, one row at least; no text becomes an object."""
    size = np.zeros(len(column), np.int64)
    if not pa.types.is_null(column.type):
        size[:] = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
    ends, a = np.cumsum(size), 0
    while a < len(column):
        b = max(a + 1, int(np.searchsorted(ends, ends[a] - size[a] + limit, side="right")))
        yield a, b
        a = b


def freed(work):
    """work, an iterator function of a Python worker, which gives its memory back at its end: workers live on."""

    def run(it):
        yield from work(it)
        give_back()

    return run


def give_back() -> None:
    """Hand the free memory of this Python process back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux" and hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def batches_by_bytes(texts: list[bytes], limit: int = 2 << 20):
    """(from, to) slices of at most about limit bytes, one text at least."""
    start, size = 0, 0
    for i, t in enumerate(texts):
        if size and size + len(t) > limit:
            yield start, i
            start, size = i, 0
        size += len(t)
    if start < len(texts):
        yield start, len(texts)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash, element by element."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


STORE = "chunk long, ids array<long>, flags array<boolean>, lengths binary, blob binary"


def chunk_store(rows: DataFrame, chunk_bytes: int) -> DataFrame:
    """rows(id, flag, text) packed into chunks of about chunk_bytes, compressed, one row each (STORE).

    Texts aren't shuffled: a task packs what it reads. The table is written once to the shared folder, bucketed by
    chunk, so that what belongs to a chunk can be brought to it without moving the texts again.
    """
    spark = rows.sparkSession
    kind = pa.schema([("chunk", pa.int64()), ("ids", pa.list_(pa.int64())), ("flags", pa.list_(pa.bool_())), ("lengths", pa.binary()), ("blob", pa.binary())])

    def pack(it):
        from pyspark import TaskContext

        made = TaskContext.get().partitionId() << 24
        for batch in it:
            ids, flags = batch.column(0), batch.column(1)
            for a, b in slices(batch.column(2), chunk_bytes):
                texts = as_bytes(batch.column(2).slice(a, b - a))
                blob = zstandard.ZstdCompressor(level=1).compress(b"".join(texts))
                sizes = np.array([len(t) for t in texts], np.int64).tobytes()
                yield pa.RecordBatch.from_pydict({"chunk": [made], "ids": [ids.slice(a, b - a).to_pylist()], "flags": [flags.slice(a, b - a).to_pylist()], "lengths": [sizes], "blob": [blob]}, schema=kind)
                made += 1

    name = f"rankviews_chunks_{uuid.uuid4().hex}"
    buckets = min(10_000, 2 + text_bytes(rows) // (4 * chunk_bytes))
    rows.mapInArrow(freed(pack), STORE).write.bucketBy(buckets, "chunk").option("path", f"{scratch_root(spark)}/{name}").saveAsTable(name)
    return spark.table(name)


def chunk_texts(row) -> list[bytes]:
    """The texts of one chunk."""
    sizes = np.frombuffer(row.lengths, np.int64)
    data = zstandard.ZstdDecompressor().decompress(row.blob, max_output_size=int(sizes.sum()) + 1)
    ends = np.cumsum(sizes).tolist()
    return [data[e - n : e] for e, n in zip(ends, sizes.tolist(), strict=True)]


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """Total bytes of a text column over all rows (1 at least)."""
    return int(docs.agg(F.sum(F.octet_length(column))).first()[0] or 0) + 1


def components(edges: DataFrame, spark: SparkSession) -> DataFrame:
    """(node, root) for every node of edges(a, b): root is the smallest node of its connected component.

    Alternates large-star and small-star steps; each is one shuffle over the remaining edges, hot nodes
    are only ever aggregated (min) and joined (AQE splits the hot side), never gathered.
    """
    e = stored(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    before = None
    while True:
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = stored(large.where("a <> b").distinct())
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
        e = stored(small.where("a <> b").distinct())
        now = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if now == before:
            break
        before = now
    return e.groupBy("a").agg(F.min("b").alias("root")).select(F.col("a").alias("node"), "root").unionByName(e.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
