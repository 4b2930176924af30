"""Histograms of attributes and scores, and their algebra."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from ..functions.scores import score_expr
from ..model import Relation, View
from ..sources.store import drop, new_path
from ..sources.views import scores_at

FINE = 4096
#: Exact quantiles: binary digits of the cells of the first pass; rows that are told by value.
CELL_BITS, TOLD_ROWS = 14, 100_000
#: Many bounds: rows that a task sorts, rows of a chunk that is dealt to them.
GROUP_ROWS, CHUNK_ROWS = 1_000_000, 1_000_000


@dataclass
class Hist:
    """Cells between bounds with their masses (sum 1) over n rows. Repeated bounds are point masses."""

    bounds: np.ndarray
    masses: np.ndarray
    n: float

    def cdf(self, x):
        """Share of rows at or below x."""
        x, b = np.asarray(x, float), self.bounds
        cum = np.concatenate([[0.0], np.cumsum(self.masses)])
        i = np.clip(np.searchsorted(b, x, side="right") - 1, 0, len(self.masses) - 1)  # past a point mass at its place
        width = b[i + 1] - b[i]
        share = np.where(width > 0, (x - b[i]) / np.where(width > 0, width, 1.0), 1.0)
        return np.where(x < b[0], 0.0, np.where(x >= b[-1], 1.0, cum[i] + np.clip(share, 0, 1) * self.masses[i]))

    def quantile(self, f):
        """Least x below which a share f of the rows lies."""
        cum = np.concatenate([[0.0], np.cumsum(self.masses)])
        return np.interp(f, cum / cum[-1], self.bounds)

    def scaled(self, w: float) -> Hist:
        return Hist(self.bounds * w, self.masses, self.n)

    def mean(self) -> float:
        return float(((self.bounds[1:] + self.bounds[:-1]) / 2 * self.masses).sum())


def _equidepth(bounds, n) -> Hist:
    b = np.asarray(bounds, float)
    return Hist(b, np.full(len(b) - 1, 1.0 / (len(b) - 1)), n)


def _fractions(b: int, kind: str, n: int):
    if kind == "equidepth":
        return np.linspace(0, 1, b + 1)
    if kind == "top":  # ranks 1, 2, 4, ... from the top: constant size, sharp where answers are
        top = 1.0 - np.minimum(2.0 ** np.arange(0, np.ceil(np.log2(max(n, 2))) + 1), n) / n
        return np.unique(np.concatenate([np.linspace(0, 1, b + 1), top]))
    raise ValueError(kind)


def attr_hist(relation: Relation, buckets: int, kind: str = "equidepth", exact: bool = False, accuracy: int = 10_000) -> dict[str, Hist]:
    """Histograms of all attributes in one aggregate, by percentile_approx (bounded state; ranks are off by n / accuracy
    at most); more bounds than it tells apart are taken at their ranks by tasks (see `many_bounds`). exact: the values at
    the very ranks, interpolated between two of them (see `exact_quantiles`).
    kind: 'equidepth', 'equiwidth', or 'top' (extra bounds at doubling ranks from the top)."""
    if kind == "equiwidth":
        edges = {a: np.linspace(*relation.domains[a], buckets + 1) for a in relation.attrs}
        cells = [F.array(*[F.count(F.when(F.least(F.floor((F.col(a) - lo) / max(hi - lo, 1e-300) * buckets), F.lit(buckets - 1)) == i, 1)) for i in range(buckets)]).alias(a) for a in relation.attrs for lo, hi in [relation.domains[a]]]
        got = relation.df.agg(*cells).first()
        return {a: Hist(edges[a], np.array(got[a], float) / max(relation.n, 1), relation.n) for a in relation.attrs}
    f = _fractions(buckets, kind, relation.n)
    if exact:
        got = exact_quantiles(relation, f)
    elif buckets > accuracy:
        got = many_bounds(relation, f)
    else:
        share = F.lit(np.asarray(f, float))  # one literal: a plan of one for each of many buckets takes longer than the pass
        got = relation.df.agg(*[F.percentile_approx(a, share, accuracy).alias(a) for a in relation.attrs]).toArrow().to_pylist()[0]
    return {a: Hist(np.array(got[a], float), np.diff(f), relation.n) for a in relation.attrs}


def many_bounds(relation: Relation, shares) -> dict[str, np.ndarray]:
    """Each attribute's values at the ranks ceil(share * n), for very many shares.

    A few quantiles cut each attribute into groups. Tasks deal their rows to the groups as packed numbers, others sort a
    group and take the values at the ranks that fall into it. Rows that equal a cut are only counted, so copies never make
    a group large. The driver gets the counts of the groups and the bounds, nothing else, and no plan names them.
    """
    n, attrs, spark = relation.n, relation.attrs, relation.df.sparkSession
    if not n:
        return {a: np.full(len(shares), np.nan) for a in attrs}
    wanted = np.clip(np.ceil(np.round(np.asarray(shares, float) * n, 6)), 1, n).astype(np.int64)
    ranks, place = np.unique(wanted, return_inverse=True)
    cuts = np.linspace(0, 1, min(-(-n // GROUP_ROWS), 10_000) + 1)
    found = relation.df.agg(*[F.percentile_approx(a, F.lit(cuts)).alias(a) for a in attrs]).toArrow().to_pylist()[0]
    edges = [np.unique(np.array(found[a], float)) for a in attrs]

    def deal(batches):
        def packed(held):
            for j, e in enumerate(edges):
                x = np.sort(np.concatenate([h[j] for h in held]))
                at = np.searchsorted(e, x, side="left")
                group = 2 * at + (e[np.minimum(at, len(e) - 1)] == x)  # odd: equals a cut
                first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
                last = np.append(first[1:], len(x))
                yield pa.RecordBatch.from_pydict({"attr": pa.array([j] * len(first), pa.int32()), "grp": pa.array(group[first], pa.int64()), "n": pa.array(last - first, pa.int64()), "x": pa.array([x[b : b + 1 if g % 2 else c].tobytes() for g, b, c in zip(group[first], first, last)], pa.binary())})

        held, rows = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append([batch.column(j).to_numpy(zero_copy_only=False) for j in range(len(edges))])
                rows += batch.num_rows
            if rows >= CHUNK_ROWS:
                yield from packed(held)
                held, rows = [], 0
        if held:
            yield from packed(held)

    path = new_path(spark, "bounds")
    relation.df.select(*attrs).mapInArrow(deal, "attr int, grp long, n long, x binary").write.parquet(path)
    parts = spark.read.schema("attr int, grp long, n long, x binary").parquet(path)
    before: dict[tuple[int, int], int] = {}
    below = [0] * len(attrs)
    for g in sorted(parts.groupBy("attr", "grp").agg(F.sum("n").alias("n")).collect()):  # a row a group
        before[g["attr"], g["grp"]] = below[g["attr"]]
        below[g["attr"]] += g["n"]

    def pick(key, rows):
        j, group = key[0].as_py(), key[1].as_py()
        low = before[j, group]
        b, c = np.searchsorted(ranks, [low + 1, low + sum(rows.column("n").to_pylist()) + 1], side="left")
        x = np.frombuffer(b"".join(rows.column("x").to_pylist()))
        x = np.full(c - b, x[0]) if group % 2 else np.sort(x)[ranks[b:c] - low - 1]
        return pa.table({"attr": pa.array([j], pa.int32()), "first": pa.array([b], pa.int64()), "x": pa.array([x.tobytes()], pa.binary())})

    got = parts.groupBy("attr", "grp").applyInArrow(pick, "attr int, first long, x binary").toArrow().to_pydict()
    drop(spark, path)
    out = np.full((len(attrs), len(ranks)), np.nan)
    for j, first, x in zip(got["attr"], got["first"], got["x"], strict=True):
        out[j, first : first + len(x) // 8] = np.frombuffer(x)
    return {a: out[j][place] for j, a in enumerate(attrs)}


def exact_quantiles(relation: Relation, shares) -> dict[str, np.ndarray]:
    """Each attribute's values at the places share * (n - 1) of its order, linear between two ranks.

    No task orders a column or holds its values: a pass counts the rows of cells, and only cells that hold a wanted rank
    between different values are cut into smaller ones by the next pass. Cells that hold few rows, or cannot be cut any
    more, are told by value. Counts of cells and values come to the driver.
    """
    place = np.asarray(shares, float) * max(relation.n - 1, 0)
    low, high = np.floor(place).astype(np.int64), np.ceil(place).astype(np.int64)
    ranks = np.unique(np.concatenate([low, high]))
    return {a: (lambda v: v[low] + (v[high] - v[low]) * (place - low))(_at_ranks(relation, a, ranks)) for a in relation.attrs}


class _Ranked(dict):
    """Values by rank; takes arrays of ranks."""

    def __getitem__(self, ranks):
        return np.array([self.get(int(k), np.nan) for k in ranks], float)


def _at_ranks(relation: Relation, a: str, ranks: np.ndarray) -> _Ranked:
    out, (lo, hi) = _Ranked(), relation.domains[a]
    rows = relation.df.select(F.col(a).alias("x"), ((F.col(a) - F.lit(float(lo))) / F.lit(float(hi - lo) or 1.0)).alias("y"))
    index = lambda bits: F.least(F.floor(F.col("y") * F.lit(2.0**bits)), F.lit((1 << bits) - 1)).cast("long")
    wanted: dict[int, int] | None = None  # cells that hold a wanted rank, rows below each
    bits, size = CELL_BITS, None
    while len(out) < len(ranks) and (wanted or wanted is None):
        last = size is not None and size <= TOLD_ROWS or bits > 48
        inside = rows if wanted is None else rows.where(index(before).isin(list(wanted)))
        key = F.col("x") if last else index(bits)
        got = inside.groupBy(key.alias("key")).agg(F.count("*").alias("n"), F.min("x").alias("lo"), F.max("x").alias("hi"), F.min(F.lit(0).cast("long") if wanted is None else index(before)).alias("up")).toArrow().to_pydict()
        up, _, n, small, large, cell = (np.array(x) for x in zip(*sorted(zip(got["up"], got["lo"], got["n"], got["lo"], got["hi"], got["key"])))) if got["n"] else [np.zeros(0)] * 6
        below = np.cumsum(n) - n
        if wanted is not None:  # counted from the start of the cell that was cut
            first = np.searchsorted(up, up, side="left")
            below = below - below[first] + np.array([wanted[int(u)] for u in up], np.int64)
        begin, end = np.searchsorted(ranks, below, side="left"), np.searchsorted(ranks, below + n, side="left")
        wanted, size = {}, 0
        for i in np.flatnonzero(end > begin):
            for k in ranks[begin[i] : end[i]].tolist():
                if small[i] == large[i] or k in (below[i], below[i] + n[i] - 1):
                    out[k] = float(small[i] if k == below[i] else large[i])
                else:
                    wanted[int(cell[i])] = int(below[i])
            size += int(n[i]) if not last and int(cell[i]) in wanted else 0
        before, bits = bits, bits + 8
    return out


def attr_hist_sketch(relation: Relation, buckets: int, k: int = 4000) -> dict[str, Hist]:
    """The same from mergeable quantile sketches (one pass, bounded state, kept and merged per load)."""
    f = [float(x) for x in np.linspace(0, 1, buckets + 1)]
    got = relation.df.agg(*[F.kll_sketch_agg_double(F.col(a), F.lit(k)).alias(a) for a in relation.attrs])
    got = got.select(*[F.kll_sketch_get_quantile_double(F.col(a), F.array(*map(F.lit, f))).alias(a) for a in relation.attrs]).first()
    return {a: _equidepth(got[a], relation.n) for a in relation.attrs}


def score_hist(view: View, buckets: int, spark) -> Hist:
    """Histogram of a view's own scores, read at equally spaced ranks (from the top down)."""
    n = view.n_rows
    ranks = np.unique(np.clip(np.round(np.linspace(1, n, buckets + 1)), 1, n).astype(int))
    known = scores_at(spark, view, ranks.tolist())
    s = np.array([known[r] for r in ranks.tolist()], float)
    share = np.diff(ranks) / max(n - 1, 1)
    return Hist(s[::-1].copy(), share[::-1].copy() if len(share) else np.ones(0), n)


def score_hist_sample(relation: Relation, weights, buckets: int, fraction: float, seed: int = 1) -> Hist:
    """From a joint sample of rows: no independence assumed."""
    rows = relation.df.sample(fraction, seed).select(score_expr(weights, relation.attrs).alias("s"))
    share = F.array(*[F.lit(float(x)) for x in np.linspace(0, 1, buckets + 1)])
    return _equidepth(rows.agg(F.percentile("s", share)).first()[0], relation.n)


def truncate_attr(h: Hist, lo: float, hi: float) -> tuple[Hist, float]:
    """The part inside an interval, renormalised, and the share of rows it keeps."""
    a, b = np.clip(lo, h.bounds[0], h.bounds[-1]), np.clip(hi, h.bounds[0], h.bounds[-1])
    edge = np.unique(np.concatenate([[a], h.bounds[(h.bounds > a) & (h.bounds < b)], [b]]))
    if len(edge) < 2:
        return Hist(np.array([a, a]), np.ones(1), h.n), 0.0
    mass = np.diff(h.cdf(edge))
    kept = float(mass.sum())
    return Hist(edge, mass / kept if kept else np.full(len(mass), 1 / len(mass)), h.n * kept), kept


def truncate_score(h: Hist, k: int) -> Hist:
    """The top k rows of a score histogram."""
    if k >= h.n:
        return h
    cut = float(h.quantile(1 - k / h.n))
    top, _ = truncate_attr(h, cut, float(h.bounds[-1]))
    return Hist(top.bounds, top.masses, k)


def regrid(h: Hist, cells: int, lo: float, hi: float) -> np.ndarray:
    """Masses over equal cells."""
    return np.diff(np.concatenate([[0.0], h.cdf(np.linspace(lo, hi, cells + 1))[1:-1], [1.0]]))


def convolve(x: Hist, y: Hist, cells: int = FINE, assign: str = "split") -> Hist:
    """Distribution of the sum of two independent values. Cell pairs (l, m) span two result cells: assign 'upper'
    puts all their mass into the upper one, 'split' half into each."""
    spans = [h.bounds[-1] - h.bounds[0] for h in (x, y)]
    width = max(sum(spans), 1e-300) / cells
    parts = [max(1, int(np.ceil(s / width - 1e-9))) for s in spans]
    a, b = (regrid(h, c, h.bounds[0], h.bounds[0] + c * width) for h, c in zip((x, y), parts, strict=True))
    size = len(a) + len(b) - 1
    full = np.maximum(np.fft.irfft(np.fft.rfft(a, size) * np.fft.rfft(b, size), size), 0.0) if size > 512 else np.convolve(a, b)
    out = np.zeros(len(a) + len(b))
    if assign == "upper":
        out[1:] += full
    else:
        out[:-1] += full / 2
        out[1:] += full / 2
    lo = x.bounds[0] + y.bounds[0]
    return Hist(lo + width * np.arange(len(out) + 1), out / out.sum(), min(x.n, y.n))


def to_equidepth(h: Hist, buckets: int) -> Hist:
    return _equidepth(h.quantile(np.linspace(0, 1, buckets + 1)), h.n)


def convolve_all(hists: dict[str, Hist], weights: dict[str, float], cells: int = FINE, assign: str = "split") -> Hist:
    """Score histogram of a weighted sum of independent attributes."""
    out = None
    for a, w in weights.items():
        if w > 0:
            h = hists[a].scaled(w)
            out = h if out is None else convolve(out, h, cells, assign)
    return out


def kth_from_hist(h: Hist, k: int, n: float | None = None) -> float:
    """Score of the k-th best row, linear inside its cell; -inf with fewer than k rows."""
    n = h.n if n is None else n
    return float(h.quantile(1 - k / n)) if k <= n else -np.inf
