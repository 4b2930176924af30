"""Where views and intermediate tables are kept: the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid
from urllib.parse import unquote

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a page of sorted tables: what a point or prefix read has to decode at least. A page costs a full read as much
#: as some hundred rows do, so pages of large tables, whose rows are rather read in full than by tids, are longer.
PAGE_ROWS, LONG_PAGE_ROWS, PAGES = 200, 2_000, 2_000


def root(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isEmpty():
            if spark.sparkContext.master.split("[")[0] != "local":
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="rankviews-"))
            found = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = found.get()
    return base.rstrip("/") + "/rankviews-views"


def new_path(spark: SparkSession, kind: str) -> str:
    return f"{root(spark)}/{kind}-{uuid.uuid4().hex}"


def kept(df: DataFrame, kind: str = "table") -> DataFrame:
    """Write once, read many times: later plans prune and push down into it."""
    path = new_path(df.sparkSession, kind)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def block_rows(n: int) -> int:
    """Rows of a file of a sorted table: at least 64 files, but neither tiny nor more than two million rows each."""
    return min(1 << 21, max(1 << 16, n // 64))


def page_rows(n: int) -> int:
    """Rows of a page of a table of n rows."""
    return min(LONG_PAGE_ROWS, max(PAGE_ROWS, n // PAGES))


def write_sorted(rows: DataFrame, path: str, n: int) -> None:
    """One file a partition, in pages that fit n rows in all, so that a filter on the sort order skips pages."""
    rows.write.option("parquet.page.row.count.limit", str(page_rows(n))).parquet(path)


def file_stats(spark: SparkSession, path: str, schema, *columns: Column):
    """(file, n, columns ...) of each file of a table: a row a block comes to the driver."""
    found = spark.read.schema(schema).parquet(path).groupBy(F.input_file_name().alias("file")).agg(F.count("*").alias("n"), *columns).collect()
    return [r.asDict() | {"file": unquote(r["file"])} for r in found if r["n"]]


def drop(spark: SparkSession, path: str) -> None:
    """Delete a stored table."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def scanned_rows(df: DataFrame) -> int:
    """Rows that the scans of an executed frame produced (pages that were skipped don't count)."""
    total, work = 0, [df._jdf.queryExecution().executedPlan()]
    while work:
        node = work.pop()
        if node.nodeName() == "AdaptiveSparkPlan":
            work.append(node.executedPlan())
            continue
        below = node.children()
        if below.isEmpty() and node.nodeName().startswith("Scan"):
            rows = node.metrics().get("numOutputRows")
            total += rows.get().value() if rows.isDefined() else 0
        work += [below.apply(i) for i in range(below.size())]
        if node.nodeName().endswith("QueryStage"):
            work.append(node.plan())
    return int(total)
