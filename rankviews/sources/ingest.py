"""Turning tables into relations of doubles in the unit box."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Relation
from .store import block_rows, file_stats, new_path, page_rows, write_sorted

#: Tids pushed into one scan, scans of one job, tids that are broadcast.
SCAN_TIDS, SCANS, BROADCAST_TIDS = 200, 40, 1_000_000
#: Planning and compiling a scan with its own list costs as much as reading so many rows.
SCAN_PRICE = 4_000_000


def as_relation(df: DataFrame, attrs: dict[str, Column], tid: Column, name: str = "relation", normalise: bool = True, nulls: str = "drop", domains: dict | None = None) -> Relation:
    """One pass for the domains, one to store, sorted by tid. NULL: the row is dropped ('drop') or takes the lower bound
    ('low'); NaN is rejected; a constant attribute becomes 0."""
    names = tuple(attrs)
    raw = df.select(tid.cast("long").alias("tid"), *[c.cast("double").alias(a) for a, c in attrs.items()])
    found = raw.agg(F.count("*").alias("n"), F.max(F.greatest(*[F.isnan(a).cast("int") for a in names], F.lit(0))).alias("nan"), *[f(a).alias(f"{k}_{a}") for a in names for k, f in (("lo", F.min), ("hi", F.max))]).first()
    if found["nan"]:
        raise ValueError("NaN among the attributes")
    span = {a: (found[f"lo_{a}"] or 0.0, found[f"hi_{a}"] or 0.0) for a in names} | (domains or {})
    raw = raw.dropna() if nulls == "drop" else raw.fillna({a: span[a][0] for a in names})
    if normalise:
        raw = raw.select("tid", *[((F.col(a) - F.lit(lo)) / F.lit(hi - lo) if hi > lo else F.lit(0.0)).alias(a) for a, (lo, hi) in span.items()])
        span = {a: (0.0, 1.0) for a in names}
    spark, path = df.sparkSession, new_path(df.sparkSession, "relation")
    parts = -(-found["n"] // block_rows(found["n"]))
    write_sorted(raw.repartitionByRange(max(1, parts), "tid").sortWithinPartitions("tid"), path, found["n"])
    files = file_stats(spark, path, raw.schema, F.min("tid").alias("lo"), F.max("tid").alias("hi"))
    blocks = tuple(sorted((r["lo"], r["hi"], r["file"]) for r in files if r["lo"] is not None))
    return Relation(spark.read.schema(raw.schema).parquet(path), names, span, sum(r["n"] for r in files), name, blocks)


def _holding(relation: Relation, tids: np.ndarray) -> list[str]:
    """The files whose range of tids holds one of these (sorted)."""
    first, last = (np.array([b[i] for b in relation.blocks], np.int64) for i in (0, 1))
    some = np.searchsorted(tids, first, side="left") < np.searchsorted(tids, last, side="right")
    return [relation.blocks[i][2] for i in np.flatnonzero(some)]


def fetch(relation: Relation, tids: np.ndarray):
    """Random access: frames that together hold the rows with these distinct tids.

    Only files whose range holds a tid are opened. Of these, scans of SCAN_TIDS tids each decode only the pages that the
    pushed tids leave (lists of more than ten are pushed as an interval, so they are pushed in tens). Where these pages and
    the price of the scans are more than the files hold, the files are read once and joined instead.
    """
    spark, tids = relation.df.sparkSession, np.sort(np.asarray(tids, np.int64))
    files = _holding(relation, tids) if relation.blocks else []
    if not len(tids) or not files:
        if relation.blocks or not len(tids):
            yield relation.df.limit(0)
        else:
            yield relation.df.join(F.broadcast(_frame(spark, tids)), "tid", "left_semi")
        return
    rows_there = relation.n * len(files) // len(relation.blocks)
    if len(tids) * page_rows(relation.n) + -(-len(tids) // SCAN_TIDS) * SCAN_PRICE > rows_there:
        rows = spark.read.schema(relation.df.schema).parquet(*files)
        wanted = _frame(spark, tids)
        yield rows.join(F.broadcast(wanted) if len(tids) <= BROADCAST_TIDS else wanted, "tid", "left_semi")
        return
    for job in range(0, len(tids), SCAN_TIDS * SCANS):
        out = None
        for at in range(job, min(job + SCAN_TIDS * SCANS, len(tids)), SCAN_TIDS):
            part = tids[at : at + SCAN_TIDS]
            found = _holding(relation, part)
            if found:
                tens = [F.col("tid").isin(part[i : i + 10].tolist()) for i in range(0, len(part), 10)]
                while len(tens) > 1:
                    tens = [x | y for x, y in zip(tens[::2], tens[1::2])] + tens[len(tens) // 2 * 2 :]
                one = spark.read.schema(relation.df.schema).parquet(*found).where(F.col("tid").isin(part.tolist()) & tens[0])
                out = one if out is None else out.unionByName(one)
        if out is not None:
            yield out


def _frame(spark, tids: np.ndarray) -> DataFrame:
    return spark.createDataFrame(pa.table({"tid": tids}))


def from_vector(df: DataFrame, column: str, dims: int, tid: str, name: str = "vectors") -> Relation:
    """The first dims numbers of an array column as attributes x1, x2, ..."""
    return as_relation(df, {f"x{i + 1}": F.get(F.col(column), F.lit(i)) for i in range(dims)}, F.col(tid), name)
