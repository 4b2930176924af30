"""Exact dedup: minimal perfect hash over historical distinct digests.

Texts are equal when identical after lower-casing A-Z. Digests (SHA-256) of the history are dealt into buckets of
bounded size; each bucket gets a minimal perfect hash (hash, displace) whose slots hold the full digest and the
locator of the winner. A lookup computes one slot and compares all 32 bytes, so a stranger that lands on a slot is
seen to be one; strangers are grouped among themselves.

Defined cases: null text counts as empty; an empty table gives no rows; the largest doc_id stays (null loses against
any number); of repeated rows with the same doc_id and text one stays; further columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import as_bytes, freed, mix64, slices, stored, table

BUCKET_KEYS = 20_000


def with_digest(docs: DataFrame, name: str = "text_sha256", only: tuple[str, ...] | None = None, fold: bool = True) -> DataFrame:
    """docs (or only some columns of it) with the hex digest of each text."""
    keep = list(only) if only is not None else docs.columns
    source = docs.select(*[F.col(c) for c in keep], F.col("text").alias("__text"))
    schema = source.drop("__text").withColumn(name, F.lit("")).schema

    def run(it):
        for batch in it:
            sha = []
            for a, b in slices(batch.column(-1)):
                text = batch.column(-1).slice(a, b - a)
                low = as_bytes(pc.ascii_lower(text) if fold and not pa.types.is_null(text.type) else text)
                sha += [hashlib.sha256(x).hexdigest() for x in low]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(sha, pa.string())], [*batch.schema.names[:-1], name])

    return source.mapInArrow(freed(run), schema)


class PerfectHash:
    """Minimal perfect hash of n distinct 32-byte digests given as an (n, 4) array of 64-bit words."""

    def __init__(self, words: np.ndarray):
        self.n = n = len(words)
        self.groups = max(1, n // 3)
        self.shift = np.zeros(self.groups, np.int64)
        group, a, b = self._parts(words)
        taken = np.zeros(n, bool)
        order = np.argsort(group, kind="stable")
        ends = np.searchsorted(group[order], np.arange(self.groups + 1))
        sizes = np.diff(ends)
        self.slot_of = np.empty(n, np.int64)
        free = None
        tries = np.arange(64, dtype=np.uint64)
        for g in np.argsort(-sizes, kind="stable"):
            k = sizes[g]
            if k == 0:
                break
            rows = order[ends[g] : ends[g + 1]]
            if k == 1:  # single keys fill the slots that are left; a negative shift names the slot itself
                if free is None:
                    free = iter(np.flatnonzero(~taken))
                s = next(free)
                self.shift[g] = -s - 1
                self.slot_of[rows] = s
                continue
            first = 0
            while True:
                d = tries + np.uint64(first)
                at = (mix64(a[rows][None, :] + d[:, None] * b[rows][None, :]) % np.uint64(n)).astype(np.int64)
                good = ~taken[at].any(1)
                near = np.sort(at, 1)
                good &= (near[:, 1:] != near[:, :-1]).all(1)
                if good.any():
                    w = int(np.argmax(good))
                    self.shift[g] = first + w
                    taken[at[w]] = True
                    self.slot_of[rows] = at[w]
                    break
                first += len(tries)
        inverse = np.empty(n, np.int64)
        inverse[self.slot_of] = np.arange(n)
        self.slots = words[inverse]  # full digests, in slot order
        self.row_of_slot = inverse

    def _parts(self, words):
        return (words[:, 0] % np.uint64(self.groups)).astype(np.int64), words[:, 1], words[:, 2] | np.uint64(1)

    def lookup(self, words: np.ndarray) -> np.ndarray:
        """Row of the indexed digest that equals each given one byte for byte, or -1."""
        if not self.n or not len(words):
            return np.full(len(words), -1, np.int64)
        group, a, b = self._parts(words)
        d = self.shift[group]
        at = np.where(d < 0, -d - 1, (mix64(a + d.astype(np.uint64) * b) % np.uint64(self.n)).astype(np.int64))
        return np.where((self.slots[at] == words).all(1), self.row_of_slot[at], -1)


def _words(hexes: pd.Series) -> np.ndarray:
    return np.frombuffer(b"".join(map(bytes.fromhex, hexes)), "<u8").reshape(-1, 4)


def _merge(history: pd.DataFrame, fresh: pd.DataFrame) -> pd.DataFrame:
    """One bucket: index the history, look the new digests up, keep the larger locator."""
    history, fresh = (x if len(x) else pd.DataFrame({"sha": [], "win": [], "size": []}) for x in (history, fresh))  # an empty side comes without columns
    win, size, known = history["win"].to_numpy(object), history["size"].to_numpy(np.int64).copy(), _words(history["sha"])
    index = PerfectHash(known)
    row = index.lookup(_words(fresh["sha"]))
    for i in np.flatnonzero(row >= 0):
        r, w = row[i], fresh["win"].iat[i]
        size[r] += fresh["size"].iat[i]
        if not pd.isna(w) and (pd.isna(win[r]) or w > win[r]):
            win[r] = w
    strangers = fresh[row < 0]
    out = pd.DataFrame({"sha": [*history["sha"], *strangers["sha"]], "keep_id": pd.array([*win, *strangers["win"]], "Int64"), "group_size": [*size, *strangers["size"]]})
    out["known"] = [True] * len(history) + [False] * len(strangers)
    return out


def group_table(history: DataFrame, fresh: DataFrame, buckets: int) -> DataFrame:
    """(sha, keep_id, group_size, known) of all digests; history, fresh: (doc_id, sha, m)."""
    def distinct(df):
        df = df.select(F.col("doc_id").alias("doc_id"), F.col("sha").alias("sha"), F.col("m").alias("m"))  # own attributes for each side
        return df.groupBy("sha").agg(F.max("doc_id").alias("win"), F.sum("m").alias("size")).withColumn("bucket", F.pmod(F.xxhash64("sha"), F.lit(buckets)))

    return distinct(history).groupBy("bucket").cogroup(distinct(fresh).groupBy("bucket")).applyInPandas(_merge, "sha string, keep_id long, group_size long, known boolean")


def exact_dedup(fresh: DataFrame, history: DataFrame | None = None) -> DataFrame:
    """Per row of both tables: doc_id, keep_id, group_size, kept, text_sha256.

    Without a history, the rows with doc_id up to the middle of the id range are the history of the others.
    """
    def units(df):
        return with_digest(df, "sha", ("doc_id",)).groupBy("doc_id", "sha").agg(F.count("*").alias("m"))

    if history is None:
        every = stored(units(fresh.select(F.col("doc_id").cast("long").alias("doc_id"), "text")))
        low, high = every.agg(F.min("doc_id"), F.max("doc_id")).first()
        old = F.coalesce(F.col("doc_id") <= F.lit((low or 0) + ((high or 0) - (low or 0)) // 2), F.lit(True))
        past, fresh = every.where(old), every.where(~old)
    else:
        past, fresh = (stored(units(x.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))) for x in (history, fresh))
        every = past.unionByName(fresh).groupBy("doc_id", "sha").agg(F.sum("m").alias("m"))
    groups = group_table(past, fresh, 1 + every.count() // BUCKET_KEYS)
    rows = every.join(groups, "sha")
    return rows.withColumn("i", F.explode(F.sequence(F.lit(1).cast("long"), "m"))).select(
        "doc_id", "keep_id", "group_size", (F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("i") == 1)).alias("kept"), F.col("sha").alias("text_sha256")
    )


def keep_exact(docs: DataFrame) -> DataFrame:
    """The rows of docs that stay, with all their columns."""
    verdict = stored(exact_dedup(docs))
    stay = verdict.where("kept").select(F.col("doc_id").alias("__id"), F.col("text_sha256").alias("__keep"))
    rows = with_digest(docs, "__sha").join(stay, F.col("doc_id").cast("long").eqNullSafe(F.col("__id")) & (F.col("__sha") == F.col("__keep")), "left_semi")
    again = verdict.where("not kept and doc_id <=> keep_id").limit(1).count()  # the same id and text in several rows
    return (rows.dropDuplicates(["doc_id", "__sha"]) if again else rows).drop("__sha")


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents"))


FOLD = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
SQL = {
    "op7_exact_dedup": f"""
WITH d AS (SELECT doc_id, {FOLD} AS t FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
       row_number() OVER (PARTITION BY t ORDER BY doc_id DESC) = 1 AS kept, sha256(t) AS text_sha256
FROM d"""
}
