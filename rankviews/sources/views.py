"""Building and reading ranked views.

A view is range-partitioned by (score descending, tid), sorted within the partitions and written once; the partition
is its block (a file), so a rank is the row's place in its block plus the rows of the blocks before. Those sums are the
score ladder: one row a block, kept with the view. A prefix read opens the files of its blocks and, by a filter pushed
on the place, decodes only their pages.
"""

from __future__ import annotations

from bisect import bisect_left

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scores import score_expr
from ..model import Block, RankQuery, Relation, View, check_monotone
from .store import block_rows, drop, file_stats, kept, new_path, write_sorted

#: Cells of the score histogram that finds where a prefix view ends.
CUT_CELLS = 4096


def in_box(df: DataFrame, ranges) -> DataFrame:
    for a, (lo, hi) in (ranges or {}).items():
        df = df.where(F.col(a).between(F.lit(float(lo)), F.lit(float(hi))))
    return df


def _above_cut(rows: DataFrame, k: int) -> DataFrame:
    """The rows down to a score that at least k of them reach (all, if there are fewer): k and a cell of CUT_CELLS."""
    lo, hi, n = rows.agg(F.min("score"), F.max("score"), F.count("*")).first()
    if n <= k or lo == hi:
        return rows
    cell = F.least(F.floor((F.col("score") - F.lit(lo)) / F.lit(hi - lo) * CUT_CELLS), F.lit(CUT_CELLS - 1))
    found = dict(map(tuple, rows.groupBy(cell.alias("cell")).count().collect()))  # at most CUT_CELLS rows
    have = 0
    for c in sorted(found, reverse=True):
        have += found[c]
        if have >= k:
            return rows.where(cell >= F.lit(c))
    return rows


def _write_view(rows: DataFrame, n: int, rows_per_block: int | None, columns) -> tuple[str, list[Block]]:
    """Store rows in rank order; the path and the ladder."""
    spark, path, order = rows.sparkSession, new_path(rows.sparkSession, "view"), [F.col("score").desc(), F.col("tid").asc()]
    rows = rows.repartitionByRange(max(1, -(-n // (rows_per_block or block_rows(n)))), *order).sortWithinPartitions(*order)
    rows = rows.select(*columns, F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("place"), F.spark_partition_id().alias("block"))
    write_sorted(rows, path, n)
    found = file_stats(spark, path, rows.schema, F.min("block").alias("block"), F.max("score").alias("hi"), F.min("score").alias("lo"))
    ladder, last = [], 0
    for r in sorted(found, key=lambda r: r["block"]):
        ladder.append(Block(r["block"], last + 1, last + r["n"], r["hi"], r["lo"], r["file"]))
        last += r["n"]
    return path, ladder


def build_view(relation: Relation, view_id: str, weights: dict[str, float], k: int | None = None, ranges=None, covering: bool = False, kind: str = "view", rows_per_block: int | None = None) -> View:
    """Order the rows of a box by a score and store the best k (or all)."""
    check_monotone(weights)
    spark, more = relation.df.sparkSession, relation.attrs if covering else ()
    columns = ["tid", "score", *more]
    rows = in_box(relation.df, ranges).select("tid", score_expr(weights, relation.attrs).alias("score"), *more)
    path, ladder = _write_view(rows if k is None else _above_cut(rows, k), relation.n if k is None else k, rows_per_block, columns)
    size = ladder[-1].last_rank if ladder else 0
    if k is not None and size > k:  # the last cell holds more than k rows: what is beyond them goes from the disk as well
        whole, staged = View(view_id, weights, path, size, True, ladder=tuple(ladder)), path
        path, ladder = _write_view(read_prefix(spark, whole, 1, k, more).select(*columns), k, rows_per_block, columns)
        drop(spark, staged)
        size = k
    return View(view_id, dict(weights), path, size, k is None or size < k, k, ranges, covering, kind, tuple(ladder))


def build_views(relation: Relation, weights: dict[str, dict[str, float]], **options) -> list[View]:
    return [build_view(relation, name, w, **options) for name, w in weights.items()]


def build_base_views(relation: Relation, **options) -> list[View]:
    """One list per attribute."""
    return [build_view(relation, f"base_{a}", {a: 1.0}, kind="base", **options) for a in relation.attrs]


def read_prefix(spark: SparkSession, view: View, lo: int, hi: int, columns: tuple[str, ...] = ()) -> DataFrame:
    """(rank, tid, score[, columns]) for lo <= rank <= hi."""
    hi = min(hi, view.n_rows)
    begin = bisect_left(view.ladder, lo, key=lambda b: b.last_rank)
    parts = view.ladder[begin : bisect_left(view.ladder, hi + 1, key=lambda b: b.first_rank)]
    schema = "tid long, score double, " + "".join(f"{c} double, " for c in columns) + "place long, block int"
    if not parts:
        return spark.createDataFrame([], schema).select(F.col("place").alias("rank"), "tid", "score", *columns)
    rows = spark.read.schema(schema).parquet(*[b.file for b in parts])
    low, high = lo - parts[0].first_rank, hi - parts[-1].first_rank  # places in the first and in the last block
    if len(parts) == 1:
        first = F.lit(parts[0].first_rank).cast("long")
        rows = rows.where(F.col("place").between(low, high))
    else:
        rows = rows.where((F.col("block") > parts[0].block_id) | (F.col("place") >= low)).where((F.col("block") < parts[-1].block_id) | (F.col("place") <= high))
        if len(parts) < 64:
            first = F.coalesce(*[F.when(F.col("block") == b.block_id, F.lit(b.first_rank).cast("long")) for b in parts])
        else:  # many blocks: their first ranks as a small table (a row a block read)
            starts = spark.createDataFrame([(b.block_id, b.first_rank) for b in parts], "block int, first long")
            rows, first = rows.join(F.broadcast(starts) if len(parts) < 100_000 else starts, "block"), F.col("first")
    return rows.select((F.col("place") + first).alias("rank"), "tid", "score", *columns)


def scores_at(spark: SparkSession, view: View, ranks: list[int]) -> dict[int, float]:
    """Scores of some ranks: from the ladder where a block begins or ends there, the others by one read of the pages that
    hold them."""
    out, inside = {}, []
    for r in sorted(set(ranks)):
        if r > view.n_rows:
            out[r] = float("-inf")
            continue
        b = view.ladder[bisect_left(view.ladder, r, key=lambda b: b.last_rank)]
        if r in (b.first_rank, b.last_rank):
            out[r] = b.max_score if r == b.first_rank else b.min_score
        else:
            inside.append((b, r))
    if inside:
        schema = "tid long, score double, place long, block int"
        places = [r - b.first_rank for b, r in inside]
        rows = spark.read.schema(schema).parquet(*sorted({b.file for b, _ in inside}))
        if len({b.block_id for b, _ in inside}) == 1:
            rows = rows.where(F.col("place").isin(places))
            found = {(inside[0][0].block_id, r["place"]): r["score"] for r in rows.select("place", "score").collect()}
        else:
            wanted = spark.createDataFrame([(b.block_id, p) for (b, _), p in zip(inside, places, strict=True)], "block int, place long")
            got = rows.where(F.col("place").isin(places) if len(places) <= 5_000 else F.lit(True)).join(F.broadcast(wanted), ["block", "place"])
            found = {(r["block"], r["place"]): r["score"] for r in got.select("block", "place", "score").collect()}  # a row a rank
        out |= {r: found[b.block_id, p] for (b, r), p in zip(inside, places, strict=True)}
    return out


def score_at(spark: SparkSession, view: View, rank: int) -> float:
    return scores_at(spark, view, [rank])[rank]


def remember(relation: Relation, query: RankQuery, answer: DataFrame, view_id: str) -> View:
    """Store an answered query (rank, tid, score) as a view."""
    rows = kept(answer.select("tid", "score"), "answer")
    path, ladder = _write_view(rows, query.k, None, ["tid", "score"])
    n = ladder[-1].last_rank if ladder else 0
    return View(view_id, dict(query.weights), path, n, n < query.k, query.k, query.ranges, False, "answer", tuple(ladder))


class ViewCatalog:
    """The views of one relation."""

    def __init__(self, relation: Relation, views=()):
        self.relation, self._views = relation, {}
        for v in views:
            self.register(v)

    def register(self, view: View) -> None:
        self._views[view.view_id] = view

    def drop(self, view_id: str) -> None:
        self._views.pop(view_id)

    def list(self) -> list[View]:
        return [self._views[k] for k in sorted(self._views)]

    def covering(self, ranges) -> list[View]:
        """Views whose box contains the query's."""
        return [v for v in self.list() if v.covers(ranges)]

    def space(self) -> int:
        return sum(v.n_rows for v in self.list())

    def frame(self, spark: SparkSession) -> DataFrame:
        """view_catalog as a table."""
        kind = "view_id string, kind string, weights map<string,double>, k_limit long, ranges map<string,struct<lo:double,hi:double>>, n_rows long, complete boolean, path string"
        rows = [(v.view_id, v.kind, {a: float(w) for a, w in v.weights.items()}, v.k_limit, v.ranges and {a: (float(x), float(y)) for a, (x, y) in v.ranges.items()}, v.n_rows, v.complete, v.path) for v in self.list()]
        return spark.createDataFrame(rows, kind)

    def blocks(self, spark: SparkSession) -> DataFrame:
        """view_blocks: the score ladders."""
        rows = [(v.view_id, b.block_id, b.first_rank, b.last_rank, b.max_score, b.min_score) for v in self.list() for b in v.ladder]
        return spark.createDataFrame(rows, "view_id string, block_id int, first_rank long, last_rank long, max_score double, min_score double")

    def rows(self, spark: SparkSession, upto: int | None = None) -> DataFrame:
        """view_rows: (view_id, rank, tid, score)."""
        out = None
        for v in self.list():
            one = read_prefix(spark, v, 1, min(v.n_rows, upto or v.n_rows)).withColumn("view_id", F.lit(v.view_id))
            out = one if out is None else out.unionByName(one)
        return out.select("view_id", "rank", "tid", "score")
