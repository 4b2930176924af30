"""LP merge: several ranked views read in lock step until no unread row can enter the answer.

The bound on unread rows never rises and the k-th score never falls as more is read, so whether a depth may stop is
monotone in the depth. A driver loop therefore reads heads of growing depth and finds the exact stop by bisection. A
step reads only the ranks that are new (files and pages by the score ladder) and looks up only the tids that are new
(files and pages by the tid); heads of up to LOCAL_ROWS rows are bisected in memory. Deeper ones stay distributed and are
joined with the relation; of these only the rows that are among the best k when they are read come to the driver, which
give the k-th score at every depth. If even these are more than LOCAL_ROWS, each probe is a top-k job.
"""

from __future__ import annotations

import heapq
import time
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scores import monotone_expr, monotone_values, score_expr, score_values
from ..model import AccessReport, RankQuery, Relation, Unanswerable, View
from ..sources.ingest import fetch
from ..sources.store import kept, scanned_rows
from ..sources.views import in_box, read_prefix, scores_at
from . import lp

#: Rows of a run's heads on the driver, which keeps those of all views of a pool and every row looked up for them.
LOCAL_ROWS = 250_000
BROADCAST_ROWS = 1_000_000
GROWTH = 4
#: Depths that are probed by one read of the views' scores.
FAN = 200
SLACK = 1e-9


def rank_rows(df: DataFrame, k: int) -> DataFrame:
    """The best k of (tid, score) as (rank, tid, score); ranks are numbered on k rows only."""
    best = df.orderBy(F.col("score").desc(), F.col("tid").asc()).limit(k)
    return best.withColumn("rank", F.row_number().over(Window.orderBy(F.col("score").desc(), F.col("tid").asc())).cast("long")).select("rank", "tid", "score")


class Heads:
    """What has been read of a relation and its views so far: heads of views and looked-up rows, on the driver."""

    def __init__(self, relation: Relation):
        self.relation, self.spark = relation, relation.df.sparkSession
        self.tid: dict[str, np.ndarray] = {}
        self.score: dict[str, np.ndarray] = {}
        self.known = np.zeros(0, np.int64)
        self.values = np.zeros((0, len(relation.attrs)))
        self.jobs = self.physical = 0

    def _collect(self, df: DataFrame):
        got = df.toArrow()
        self.jobs += 1
        self.physical += scanned_rows(df)
        return got

    def read(self, views: list[View], depth: int) -> None:
        """The first depth rows of each view; only ranks that are not held are read."""
        out, attrs = None, self.relation.attrs
        views = list({v.path: v for v in views}.values())
        wide = all(v.covering for v in views)
        for i, v in enumerate(views):
            have, upto = len(self.tid.setdefault(v.path, np.zeros(0, np.int64))), min(depth, v.n_rows)
            self.score.setdefault(v.path, np.zeros(0))
            if have < upto:
                one = read_prefix(self.spark, v, have + 1, upto, attrs if wide else ()).select(F.lit(i).alias("view"), "rank", "tid", "score", *(attrs if wide else ()))
                out = one if out is None else out.unionByName(one)
        if out is None:
            return
        got = self._collect(out)
        view, rank, tid = (got.column(c).to_numpy().astype(np.int64) for c in ("view", "rank", "tid"))
        score = got.column("score").to_numpy().astype(float)
        for i, v in enumerate(views):
            mine = np.flatnonzero(view == i)
            mine = mine[np.argsort(rank[mine], kind="stable")]
            self.tid[v.path], self.score[v.path] = np.concatenate([self.tid[v.path], tid[mine]]), np.concatenate([self.score[v.path], score[mine]])
        if wide:
            self._hold(tid, np.stack([got.column(a).to_numpy().astype(float) for a in attrs], 1))

    def _hold(self, tid: np.ndarray, values: np.ndarray) -> None:
        tid, values = np.concatenate([self.known, tid]), np.concatenate([self.values, values])
        self.known, first = np.unique(tid, return_index=True)
        self.values = values[first]

    def look_up(self, tids: np.ndarray) -> None:
        """Random access to the rows of tids that are not held."""
        new = np.setdiff1d(tids, self.known)
        if len(new):
            for part in fetch(self.relation, new):
                got = self._collect(part)
                self._hold(got.column("tid").to_numpy().astype(np.int64), np.stack([got.column(a).to_numpy().astype(float) for a in self.relation.attrs], 1))

    def rows(self, tids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Attribute values of tids that were looked up, and whether the relation has them."""
        if not len(self.known):
            return np.zeros((len(tids), self.values.shape[1])), np.zeros(len(tids), bool)
        at = np.minimum(np.searchsorted(self.known, tids), len(self.known) - 1)
        return self.values[at], self.known[at] == tids


class PrefixReader:
    """Rows of several views up to a depth, looked up and scored."""

    def __init__(self, relation: Relation, query: RankQuery, views: list[View], kind: str | None = None, heads: Heads | None = None):
        self.relation, self.query, self.views, self.kind = relation, query, views, kind
        self.used = [a for a in relation.attrs if query.weights.get(a, 0) > 0]
        self.spark = relation.df.sparkSession
        self.deepest = max(v.n_rows for v in views)
        self.heads = heads or Heads(relation)
        self.jobs = self.physical = 0
        self.depth = 0
        self.scores: list[np.ndarray] = []
        self.score_of_rank: dict[tuple[str, int], float] = {}

    def resolved(self, depth: int) -> DataFrame:
        """(pos, view, rank, tid, view_score, score), all distributed; score is null outside the query's box."""
        r, out, attrs = len(self.views), None, self.relation.attrs
        wide = all(v.covering for v in self.views)
        for i, v in enumerate(self.views):
            rows = read_prefix(self.spark, v, 1, min(depth, v.n_rows), attrs if wide else ())
            rows = rows.select(((F.col("rank") - 1) * r + (i + 1)).alias("pos"), F.lit(i).alias("view"), "rank", "tid", F.col("score").alias("view_score"), *(attrs if wide else ()))
            out = rows if out is None else out.unionByName(rows)
        if not wide:
            fits = sum(min(depth, v.n_rows) for v in self.views) <= BROADCAST_ROWS
            out = self.relation.df.join(F.broadcast(out) if fits else out, "tid")
        inside = F.lit(True)
        for a, (lo, hi) in (self.query.ranges or {}).items():
            inside &= F.col(a).between(F.lit(float(lo)), F.lit(float(hi)))
        score = score_expr(self.query.weights, attrs) if self.kind is None else monotone_expr(self.kind, self.used, self.query.weights)
        return out.select("pos", "view", "rank", "tid", "view_score", F.when(inside, score).alias("score"))

    def entrants(self, depth: int) -> DataFrame:
        """(tid, pos, score) of the rows that are among the best k of a part of the rows when they are read in turn: a
        superset of those that are among the best k of all, whatever the parts. Ties with the k-th score stay."""
        found, k = self.resolved(depth), self.query.k
        found = found.groupBy("tid").agg(F.min("pos").alias("pos"), F.first("score").alias("score")).where("score is not null")

        def entering(batches):
            best: list[float] = []
            for batch in batches:
                keep = []
                for i, s in enumerate(batch.column(2).to_numpy()):
                    if len(best) < k:
                        heapq.heappush(best, s)
                    elif s >= best[0]:
                        heapq.heapreplace(best, s)
                    else:
                        continue
                    keep.append(i)
                yield batch.take(pa.array(keep, pa.int64()))

        return found.sortWithinPartitions("pos").mapInArrow(entering, "tid long, pos long, score double")

    def _scored(self, tids: np.ndarray) -> np.ndarray:
        """Query scores; nan outside the box."""
        x, there = self.heads.rows(tids)
        x = {a: x[:, j] for j, a in enumerate(self.relation.attrs)}
        score = score_values(self.query.weights, x) if self.kind is None else monotone_values(self.kind, {a: x[a] for a in self.used}, self.query.weights)
        for a, (lo, hi) in (self.query.ranges or {}).items():
            there = there & (x[a] >= lo) & (x[a] <= hi)
        return np.where(there, score, np.nan)

    def load(self, depth: int) -> None:
        self.depth = depth
        r, ends = len(self.views), [min(depth, v.n_rows) for v in self.views]
        self.local = self.told = sum(ends) <= LOCAL_ROWS
        if not self.local:
            # one row a tid, and only those that can matter at some depth, written to the shared folder
            self.frame = kept(self.entrants(depth), "prefix")
            self.told = self.frame.count() <= LOCAL_ROWS
            if self.told:
                got = self.frame.toArrow()
                order = np.argsort(got.column("pos").to_numpy(), kind="stable")
                self.tid, self.pos, self.score_of = (got.column(c).to_numpy()[order] for c in ("tid", "pos", "score"))
            self.jobs += 2 + self.told
            self.physical += sum(ends) + (0 if all(v.covering for v in self.views) else self.relation.n)
            return
        before = self.heads.jobs, self.heads.physical
        self.heads.read(self.views, depth)
        tid = [self.heads.tid[v.path][:n] for v, n in zip(self.views, ends, strict=True)]
        self.scores = [self.heads.score[v.path][:n] for v, n in zip(self.views, ends, strict=True)]
        pos = np.concatenate([np.arange(n, dtype=np.int64) * r + i + 1 for i, n in enumerate(ends)])
        tid = np.concatenate(tid)
        self.heads.look_up(tid)
        self.jobs, self.physical = self.jobs + self.heads.jobs - before[0], self.physical + self.heads.physical - before[1]
        order = np.argsort(pos, kind="stable")
        self.all_tids, self.all_pos = tid[order], pos[order]
        score = self._scored(self.all_tids)
        good = ~np.isnan(score)
        tid, pos, score = self.all_tids[good], self.all_pos[good], score[good]
        _, first = np.unique(tid, return_index=True)  # a tid read from two views is held once, from its first position
        first.sort()
        self.tid, self.pos, self.score_of = tid[first], pos[first], score[first]

    def distinct_upto(self, p: int) -> int:
        """Different tids among the first p accesses."""
        if self.local:
            return len(np.unique(self.all_tids[self.all_pos <= p]))
        self.jobs += 1
        return self.resolved(-(-p // len(self.views))).where(F.col("pos") <= p).select("tid").distinct().count()

    def rows_at(self, p: int) -> np.ndarray:
        """How many rows of each view the first p accesses read (views that have ended stay at their end)."""
        r = len(self.views)
        return np.array([min((p - i - 1) // r + 1, v.n_rows) if p >= i + 1 else 0 for i, v in enumerate(self.views)])

    def last_scores(self, p: int) -> np.ndarray:
        n = self.rows_at(p)
        if self.local:
            return np.array([s[k - 1] if k else np.inf for s, k in zip(self.scores, n, strict=True)])
        self.foresee([p])
        return np.array([self.score_of_rank[v.path, int(k)] if k else np.inf for v, k in zip(self.views, n, strict=True)])

    def foresee(self, positions: list[int]) -> None:
        """Read the scores that the views have after each of these numbers of accesses, by a job a view."""
        if self.local:
            return
        at = np.array([self.rows_at(p) for p in positions])
        for i, v in enumerate(self.views):
            new = [k for k in np.unique(at[:, i]).tolist() if k and (v.path, k) not in self.score_of_rank]
            if new:
                self.jobs += 1
                self.score_of_rank |= {(v.path, k): s for k, s in scores_at(self.spark, v, new).items()}

    def kth(self, p: int) -> float:
        k = self.query.k
        if self.told:
            have = self.score_of[: np.searchsorted(self.pos, p, side="right")]
            return float(np.partition(have, len(have) - k)[len(have) - k]) if len(have) >= k else -np.inf
        self.jobs += 1
        best = self.frame.where(F.col("pos") <= p).orderBy(F.col("score").desc()).limit(k).agg(F.count("*"), F.min("score")).first()
        return best[1] if best[0] == k else -np.inf

    def nothing_unread(self, p: int) -> bool:
        """A complete view that covers the query has been read to its end."""
        return any(v.complete and n >= v.n_rows for v, n in zip(self.views, self.rows_at(p), strict=True))

    def answer(self, upto: int | None = None) -> DataFrame:
        k = self.query.k
        if self.told:
            have = np.arange(len(self.pos)) if upto is None else np.arange(np.searchsorted(self.pos, upto, side="right"))
            best = have[np.lexsort((self.tid[have], -self.score_of[have]))][:k]
            rows = [(i + 1, int(self.tid[j]), float(self.score_of[j])) for i, j in enumerate(best)]
            return self.spark.createDataFrame(rows, "rank long, tid long, score double")
        have = self.frame if upto is None else self.frame.where(F.col("pos") <= upto)
        return rank_rows(have.select("tid", "score"), k)


def stops(ceiling: float, kth: float, ties: str) -> bool:
    slack = SLACK * max(1.0, abs(kth)) if np.isfinite(kth) else 0.0
    return ceiling <= kth + slack if ties == "any" else ceiling < kth - slack


class Search:
    """Finds the least access position at which a run may stop."""

    def __init__(self, reader: PrefixReader, bound, check: str, on_exhaust: str):
        self.reader, self.bound, self.check, self.on_exhaust = reader, bound, check, on_exhaust
        self.lp_calls, self.lp_seconds, self.seen = 0, 0.0, {}

    def test(self, p: int) -> bool:
        reader = self.reader
        if p in self.seen:
            return self.seen[p][0]
        kth = reader.kth(p)
        if reader.nothing_unread(p):
            ok, top, duals = True, -np.inf, ()
        elif not np.isfinite(kth):
            ok, top, duals = False, np.inf, ()
        else:
            s = reader.last_scores(p)
            begun = time.perf_counter()
            top, duals = self.bound(s)
            self.lp_seconds += time.perf_counter() - begun
            self.lp_calls += 1
            ok = stops(top, kth, reader.query.ties)
        self.seen[p] = (ok, top, kth, tuple(duals))
        return ok

    def limit(self) -> int:
        """Depth at which reading ends for certain."""
        ends = [v.n_rows for v in self.reader.views]
        complete = [v.n_rows for v in self.reader.views if v.complete]
        if self.on_exhaust == "freeze":
            return max(ends) if not complete else min(complete)
        short = [v.n_rows for v in self.reader.views if not v.complete]
        return min([*short, *complete])

    def run(self, first_depth: int, strategy: str) -> int | None:
        """The stop position, or None if the views end first."""
        r, limit = len(self.reader.views), max(self.limit(), 1)
        if strategy == "linear":
            self.reader.load(limit)
            step = r if self.check == "round" else 1
            return next((p for p in range(step, limit * r + 1, step) if self.test(p)), None)
        low, depth = 0, min(max(first_depth, 1), limit)
        while True:
            self.reader.load(depth)
            if self.test(depth * r):
                break
            if depth >= limit:
                return None
            low, depth = depth, min(depth * GROWTH, limit)
        unit = r if self.check == "round" else 1
        lo, hi = low * r // unit, depth * r // unit  # not at lo, at hi
        while hi - lo > 1:
            far = not self.reader.local
            mids = sorted({lo + (hi - lo) * i // (FAN + 1) for i in range(1, FAN + 1)} - {lo}) if far else [(lo + hi) // 2]
            self.reader.foresee([m * unit for m in mids])
            before, after = -1, len(mids)
            while after - before > 1:
                at = (before + after) // 2
                if self.test(mids[at] * unit):
                    after = at
                else:
                    before = at
            lo, hi = mids[before] if before >= 0 else lo, mids[after] if after < len(mids) else hi
        self.test(hi * unit)
        return hi * unit


def finish(algorithm, reader, search, p, began) -> tuple[DataFrame, AccessReport]:
    r = len(reader.views)
    rows = reader.rows_at(p)
    _, top, kth, duals = search.seen[p]
    report = AccessReport(algorithm, reader.query.k, r, -(-p // r), int(rows.sum()), int(rows.sum()), search.lp_calls, search.lp_seconds, 0.0, reader.physical, reader.jobs, False, top, kth, duals)
    # what was read beyond the stop cannot enter a canonical answer; with 'any' the buffer at the stop is the answer
    answer = reader.answer(p if reader.query.ties == "any" else None)
    report.seconds = time.perf_counter() - began
    return answer, report


def first_probe(k: int) -> int:
    """Depth of the first read: rows of a view are cheap, each further step costs two jobs."""
    return max(2 * k, 256)


def lp_bound(relation: Relation, query: RankQuery, views: list[View]):
    """The bound on unread rows, and its duals, as a function of the last scores of the views."""
    lo, hi = relation.box(query.ranges)
    w, a = relation.vector(query.weights), np.array([relation.vector(v.weights) for v in views])

    def bound(s):
        value, _, duals = lp.ceiling(w, a, s, lo, hi)
        return value, duals

    return bound


def reads_beyond(relation: Relation, query: RankQuery, views: list[View], depth: int, heads: Heads | None = None) -> bool:
    """Whether the merge reads more than depth rows of each view; no deeper row is read to tell."""
    reader = PrefixReader(relation, query, views, heads=heads)
    search = Search(reader, lp_bound(relation, query, views), "round", "fail")
    if depth >= search.limit():
        return False
    reader.load(depth)
    return not search.test(depth * len(views))


def lp_merge(relation: Relation, query: RankQuery, views: list[View], strategy: str = "gallop", on_exhaust: str = "fail", check: str = "round", first_depth: int | None = None, stats=None, base: list[View] = (), heads: Heads | None = None):
    """(answer(rank, tid, score), AccessReport). on_exhaust: what to do when a prefix view ends before the stop:
    'fail' raises Unanswerable, 'freeze' keeps its last bound and goes on with the others, 'fallback' goes on with the
    complete views and the given base views (they are built beforehand, never within a query).
    strategy: 'gallop', 'linear' (every position in turn, small inputs) or 'one_shot' (starts at the predicted depth).
    heads: rows read by earlier queries on the relation, to be used and added to.
    """
    began = time.perf_counter()
    query.validate(relation.attrs)
    if not views:
        raise Unanswerable("no views")
    if not all(v.covers(query.ranges) for v in views):
        raise Unanswerable("a view's range does not contain the query's")
    reader = PrefixReader(relation, query, views, heads=heads)
    search = Search(reader, lp_bound(relation, query, views), check, on_exhaust)
    depth = first_depth or first_probe(query.k)
    if strategy == "one_shot" and stats is not None:
        from .predict import predict_accesses

        guess = predict_accesses(query, views, stats)
        depth = int(guess.depth * 1.2) + 1 if guess.feasible else depth
    p = search.run(depth, strategy)
    if p is not None:
        return finish("lp_merge", reader, search, p, began)
    if on_exhaust == "fallback":
        missing = [v for v in base if v.view_id not in {x.view_id for x in views}]
        if not missing:
            raise Unanswerable("the views end before the answer is certain, and there are no base views to go on with")
        answer, report = lp_merge(relation, query, [*[v for v in views if v.complete], *missing], strategy, "freeze", check, heads=reader.heads)
        report.exhausted = True
        report.sorted += int(reader.rows_at(search.limit() * len(views)).sum())
        report.random = report.sorted
        return answer, report
    raise Unanswerable(f"the views end at depth {search.limit()} before the answer is certain")


def progressive(relation: Relation, query: RankQuery, views: list[View]) -> DataFrame:
    """(rank, tid, score, final_depth): the depth at which each answer row is known to be final."""
    answer, report = lp_merge(relation, query, views)
    lo, hi = relation.box(query.ranges)
    w, a = relation.vector(query.weights), np.array([relation.vector(v.weights) for v in views])
    reader = PrefixReader(relation, query, views)
    reader.load(report.depth)
    r, out = len(views), []
    for rank, tid, score in answer.collect():  # k rows
        low, high = 0, report.depth
        while high - low > 1:
            mid = (low + high) // 2
            done = reader.nothing_unread(mid * r) or lp.ceiling(w, a, reader.last_scores(mid * r), lo, hi)[0] < score - SLACK * max(1.0, abs(score))
            low, high = (low, mid) if done else (mid, high)
        out.append((rank, tid, score, high))
    return relation.df.sparkSession.createDataFrame(out, "rank long, tid long, score double, final_depth long")


def answer_by_prefix(relation: Relation, query: RankQuery, view: View) -> DataFrame:
    """The answer of a view whose direction is the query's: its first k rows, scores rescaled."""
    v, q = relation.vector(view.weights), relation.vector(query.weights)
    at = int(np.argmax(v))
    factor = q[at] / v[at] if v[at] else 0.0
    if not np.allclose(v * factor, q) or factor <= 0 or (view.k_limit is not None and view.k_limit < query.k):
        raise Unanswerable("the view's direction or length does not fit")
    rows = read_prefix(relation.df.sparkSession, view, 1, query.k)
    tids = rows.select("tid").toArrow().column("tid").to_numpy()  # k rows
    best = reduce(DataFrame.unionByName, fetch(relation, tids)).select("tid", score_expr(query.weights, relation.attrs).alias("score"))
    return rank_rows(best, query.k)


def unread_challengers(relation: Relation, query: RankQuery, views: list[View], depth: int, kth: float) -> DataFrame:
    """Rows that no view has shown up to a depth and that reach the k-th score (none, if the stop is right)."""
    spark = relation.df.sparkSession
    seen = None
    for v in views:
        one = read_prefix(spark, v, 1, min(depth, v.n_rows)).select("tid")
        seen = one if seen is None else seen.unionByName(one)
    rows = in_box(relation.df, query.ranges).join(seen.distinct(), "tid", "left_anti")
    return rows.select("tid", score_expr(query.weights, relation.attrs).alias("score")).where(F.col("score") >= F.lit(kth))


__all__ = ["Heads", "PrefixReader", "Search", "answer_by_prefix", "finish", "lp_merge", "monotone_expr", "progressive", "rank_rows", "reads_beyond", "stops", "unread_challengers"]
