"""n-gram Jaccard self-join with adaptive multi-match prefixes, and its connected components.

A set of n shingles keeps, in one global order (rare first), a prefix of n - ceil(t n) + l shingles; two sets of
similarity t share at least min(l, l') of them. Each document takes the l whose estimated cost (postings read, plus
candidates times the price of one verification) is least, so documents with frequent shingles get longer prefixes
and ask for more shared ones. Document frequencies are estimated over all documents in a fixed-size table of hashed
counts; any global order keeps the join exact, the counts only decide how good it is.

Equal sets are one class with one representative. Links are found in steps that skip what is known: two star steps
(one hub per posting list against the rest of it) connect large groups of near copies by a linear number of verified
pairs; then all pairs of a posting list that lie in different components are counted, filtered by the multi-match rule and verified,
unless links found in the same group of pairs connect them. Posting lists are cut into blocks by hash, counts travel as
packed arrays, and sets are shipped once to a pair of blocks instead of once to a pair of documents. So no component is
lost and no hot list meets in one task.

Defined cases: null or blank text has the empty set and is alone; texts with fewer words than the shingle are one
shingle; rows with equal doc_id count as one document; a null doc_id links with nothing and is its own component
(null); empty tables give no rows; other columns are ignored. Shingles are compared by 64-bit fingerprints.
"""

from __future__ import annotations

import hashlib
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import as_bytes, components, forget, freed, mix64, slices, stored, table, text_bytes, tidy

SKETCH = 1 << 17
MAX_MATCHES = 8
#: Expected partners a rare shingle has by chance, and the price of verifying a candidate of n shingles against that of
#: reading one posting (two sets travel for it, so n).
RARE_MATCHES, VERIFY_PRICE = 0.2, 1.0
BLOCK = 128
#: A shingle whose hashed count is so far above the usual one is taken as frequent.
HOT = 4096
GROUP_BYTES = 4 << 20
#: Pairs of a posting list that one group of blocks meets at most on average.
GROUP_PAIRS = 1 << 18


class ShingleHasher:
    """Distinct shingle fingerprints of lower-cased texts, sorted within each text."""

    def __init__(self, k: int):
        self.k, self.words = k, {}

    def _ids(self, tokens):
        if len(self.words) > 300_000:
            self.words.clear()
        known = self.words
        for w in set(tokens).difference(known):
            known[w] = xxhash.xxh64_intdigest(w)
        return np.fromiter(map(known.__getitem__, tokens), np.uint64, len(tokens))

    def __call__(self, texts: list[bytes]):
        """(fingerprints, ends): those of text i are fingerprints[ends[i-1]:ends[i]]."""
        split = [t.split() for t in texts]
        count = np.array([len(s) for s in split], np.int64)
        flat = self._ids([w for s in split for w in s])
        k, n = self.k, len(flat)
        h = mix64(flat + np.uint64(k))
        for j in range(1, min(k, n)):
            h[: n - j] = mix64(h[: n - j] * np.uint64(31) + flat[j:])
        ends = np.cumsum(count)
        owner = np.repeat(np.arange(len(texts)), count)
        good = np.arange(n) + k <= ends[owner] if n else np.zeros(0, bool)
        h, owner = h[good], owner[good]
        short = np.flatnonzero((count > 0) & (count < k))
        if len(short):
            h = np.concatenate([h, np.array([xxhash.xxh64_intdigest(b" ".join(split[i]), seed=len(split[i])) for i in short], np.uint64)])
            owner = np.concatenate([owner, short])
        order = np.argsort(h)
        order = order[_stable(owner[order])]
        h, owner = h[order], owner[order]
        new = np.ones(len(h), bool)
        new[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])
        h, owner = h[new], owner[new]
        return h, np.searchsorted(owner, np.arange(1, len(texts) + 1))


def _stable(owner: np.ndarray) -> np.ndarray:
    """Stable order of small numbers; 16-bit ones are sorted by radix."""
    return np.argsort(owner.astype(np.uint16) if len(owner) and owner.max() < 1 << 16 else owner, kind="stable")


def _lists(flat: np.ndarray, cut: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(flat, pa.int64()))


def least_overlap(n: np.ndarray, percent: int) -> np.ndarray:
    return -(-percent * n // 100)


def adaptive_prefixes(h: np.ndarray, ends: np.ndarray, counts: np.ndarray, percent: int):
    """Per set: the number of matches l to ask for and its prefix, rare shingles first. Returns (l, prefixes)."""
    starts = np.concatenate([[0], ends[:-1]])
    n = ends - starts
    owner = np.repeat(np.arange(len(n)), n)
    freq = counts[(h & np.uint64(len(counts) - 1)).astype(np.int64)].astype(np.int64)
    order = np.argsort(freq, kind="stable")  # shingles of one frequency stay in the order of their fingerprints
    order = order[_stable(owner[order])]
    h = h[order]
    noise = int(np.median(counts))
    postings = np.maximum(freq[order] - noise, 0) + RARE_MATCHES
    reach = np.concatenate([[0], np.cumsum(postings)])
    need = least_overlap(n, percent)
    cost = []
    for m in range(1, MAX_MATCHES + 1):
        upto = starts + np.minimum(n - need + m, n)
        read = (reach[upto] - reach[starts]).astype(float)
        cost.append(np.where(m <= np.maximum(need, 1), read + read / m * (n * VERIFY_PRICE) + m, np.inf))
    matches = np.argmin(np.array(cost), 0) + 1 if len(n) else np.zeros(0, np.int64)
    length = np.minimum(n - need + matches, n)
    return matches.astype(np.int32), [h[s : s + p].view(np.int64) for s, p in zip(starts, length, strict=True)]


def _texts(docs: DataFrame, id_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc"), F.col("text").alias("text"))


def _sets(batch, hasher):
    """Slices of a (doc, text) batch: ids, fingerprints, ends."""
    for a, b in slices(batch.column(1), 4 << 20):
        text = batch.column(1).slice(a, b - a)
        low = as_bytes(text if pa.types.is_null(text.type) else pc.ascii_lower(text))
        yield batch.column(0).slice(a, b - a).to_pylist(), *hasher(low)


def signature(items: bytes) -> bytes:
    return hashlib.blake2b(items, digest_size=16).digest()


SUMMARY = pa.schema([("doc", pa.int64()), ("sig", pa.binary()), ("n", pa.int64()), ("counts", pa.list_(pa.int32()))])
PREFIX = pa.schema([("doc", pa.int64()), ("sig", pa.binary()), ("n", pa.int64()), ("l", pa.int32()), ("rare", pa.list_(pa.int64())), ("hot", pa.list_(pa.int64()))])
SETS = pa.schema([("doc", pa.int64()), ("items", pa.binary())])


def _blocks(count: str, key: str = "doc") -> Column:
    """The block of a member of a group with so many members: about BLOCK members share one."""
    return F.pmod(F.xxhash64(key), F.ceil(F.col(count) / BLOCK))


def pair_groups(lists: DataFrame, least: int) -> int:
    """Groups for the pairs of posting lists(tok, df): their number follows the pairs, which short texts with frequent
    shingles have many of, and not the bytes of the texts."""
    pairs = lists.agg(F.sum(F.col("df").cast("double") * F.col("df") / 2)).first()[0] or 0
    return max(least, 1 + int(pairs // GROUP_PAIRS))


def linked(docs: DataFrame, k: int = 3, percent: int = 90, id_col: str = "doc_id") -> DataFrame:
    """(doc, sig, n, root) per row: the size of its set and the smallest doc reachable by links."""
    spark, texts = docs.sparkSession, _texts(docs, id_col)
    tidy(spark)
    groups = 4 + text_bytes(texts) // GROUP_BYTES

    def summarise(it):
        hasher, counts = ShingleHasher(k), np.zeros(SKETCH, np.int64)
        for batch in it:
            for ids, h, ends in _sets(batch, hasher):
                counts += np.bincount((h & np.uint64(SKETCH - 1)).astype(np.int64), minlength=SKETCH)
                s = np.concatenate([[0], ends])
                yield pa.RecordBatch.from_pydict({"doc": ids, "sig": [signature(h[a:b].tobytes()) for a, b in zip(s, ends)], "n": np.diff(s), "counts": [None] * len(ids)}, schema=SUMMARY)
        yield pa.RecordBatch.from_pydict({"doc": [None], "sig": [None], "n": [None], "counts": [np.minimum(counts, 2**31 - 1).astype(np.int32)]}, schema=SUMMARY)

    both = stored(texts.mapInArrow(freed(summarise), "doc long, sig binary, n long, counts array<int>"))
    rows = both.where("sig is not null").select("doc", "sig", "n")
    # SKETCH sums come to the driver, however large the input is
    counts = np.zeros(SKETCH, np.int64)
    sums = both.where("counts is not null").select(F.posexplode("counts")).groupBy("pos").agg(F.sum(F.col("col").cast("long")).alias("c")).toArrow()
    counts[sums.column("pos").to_numpy()] = sums.column("c").to_numpy()

    reps = rows.where("n > 0 and doc is not null").groupBy("sig").agg(F.min("doc").alias("doc"))

    def prefixes(it):
        hasher, noise = ShingleHasher(k), int(np.median(counts))
        for batch in it:
            for ids, h, ends in _sets(batch, hasher):
                s = np.concatenate([[0], ends])
                first: dict[bytes, tuple] = {}  # copies within a slice meet here
                for i, d in enumerate(ids):
                    if d is not None and s[i] < s[i + 1]:
                        g = signature(h[s[i] : s[i + 1]].tobytes())
                        first[g] = min(first.get(g, (d, i)), (d, i))
                if not first:
                    continue
                at = np.array([i for _, i in first.values()])
                sub = np.concatenate([h[s[i] : s[i + 1]] for i in at])
                l, tok = adaptive_prefixes(sub, np.cumsum(s[at + 1] - s[at]), counts, percent)
                flat, ends = np.concatenate(tok), np.cumsum([len(x) for x in tok])
                often = counts[flat & (SKETCH - 1)] - noise > HOT
                rare, hot = (_lists(flat[some], np.concatenate([[0], np.cumsum(some)])[np.concatenate([[0], ends])]) for some in (~often, often))
                yield pa.RecordBatch.from_arrays([pa.array([d for d, _ in first.values()], pa.int64()), pa.array(list(first), pa.binary()), pa.array(s[at + 1] - s[at], pa.int64()), pa.array(l, pa.int32()), rare, hot], schema=PREFIX)

    kept = texts.mapInArrow(freed(prefixes), "doc long, sig binary, n long, l int, rare array<long>, hot array<long>")
    kept = kept.join(reps.select(F.col("doc").alias("__d"), F.col("sig").alias("__s")), (F.col("doc") == F.col("__d")) & (F.col("sig") == F.col("__s")), "left_semi")
    kept = stored(kept.select("doc", "n", "l", "rare", "hot"))
    # a shingle of one document alone joins nothing. The counts bound how often a rare one occurs, and with it the size of
    # a window; frequent ones need no such look
    rare = kept.select("doc", "n", "l", F.explode("rare").alias("tok")).withColumn("df", F.count("*").over(Window.partitionBy("tok"))).where("df > 1").drop("df")
    found = stored(rare.unionByName(kept.select("doc", "n", "l", F.explode("hot").alias("tok"))))
    forget(kept)

    # clusters of likely relatives, only to ship sets in blocks: the smallest document that shares a prefix shingle
    hub = found.groupBy("tok").agg(F.min("doc").alias("hub"))
    cluster = stored(found.join(hub, "tok").groupBy("doc").agg(F.min("hub").alias("near")))
    # only clusters of several blocks need their size
    large = cluster.groupBy("near").agg(F.count("*").alias("size")).where(F.col("size") > BLOCK)
    near = cluster.join(large, "near", "left").select("doc", F.xxhash64("near", F.when(F.col("size").isNull(), 0).otherwise(_blocks("size"))).alias("blk"))
    postings = stored(found.join(near, "doc"))
    forget(found, cluster)

    def ship(it):
        hasher = ShingleHasher(k)
        for batch in it:
            for ids, h, ends in _sets(batch, hasher):
                s = np.concatenate([[0], ends])
                yield pa.RecordBatch.from_pydict({"doc": ids, "items": [h[x:y].tobytes() for x, y in zip(s, ends)]}, schema=SETS)

    def needed(pairs: pd.DataFrame) -> pd.DataFrame:
        every = np.unique(np.concatenate([pairs["a"].to_numpy(np.int64), *(np.frombuffer(x, np.int64) for x in pairs["bs"])]))
        return pd.DataFrame({"g": pairs["g"].iat[0], "doc": every})

    def check(pairs: pd.DataFrame, items: pd.DataFrame) -> pd.DataFrame:
        have: dict[int, list] = {}
        for d, x in zip(items["doc"], items["items"], strict=True) if len(items) else ():
            have.setdefault(d, []).append(np.frombuffer(x, np.uint64))
        out, up = [], {}

        def top(d):
            while (u := up.get(d, d)) != d:
                up[d] = d = up.get(u, u)
            return d

        # links that join what this group's links have joined already add nothing to the components
        for a, packed in zip(pairs["a"], pairs["bs"], strict=True) if len(pairs) else ():
            for b in np.unique(np.frombuffer(packed, np.int64)).tolist():
                if (x := top(a)) != (y := top(b)) and any(_similar(p, q, percent) for p in have[a] for q in have[b]):
                    up[y] = x
                    out.append((a, b))
        return pd.DataFrame(out, columns=["a", "b"]).astype("int64")

    known: list[DataFrame] = []  # the sets of documents that were in a candidate pair so far

    def verified(pairs: DataFrame) -> DataFrame:
        """Links among pairs(g, a, bs), enough for the components; every set goes once to each group g that needs it."""
        pairs = stored(pairs.select("g", "a", "bs"))
        need = stored(pairs.groupBy("g").applyInPandas(needed, "g long, doc long"))
        new = need.select("doc").distinct()
        for old in known:
            new = new.join(old.select("doc"), "doc", "left_anti")
        new = stored(new)
        if not new.isEmpty():
            some = texts.where("text is not null").join(new.withColumnRenamed("doc", "__d"), F.col("doc") == F.col("__d"), "left_semi")
            known.append(stored(some.mapInArrow(freed(ship), "doc long, items binary").dropDuplicates(["doc", "items"])))
        forget(new)
        if not known:
            return spark.createDataFrame([], "a long, b long")
        there = reduce(DataFrame.unionByName, known).join(need, "doc").select("g", "doc", "items")
        links = stored(pairs.groupBy("g").cogroup(there.groupBy("g")).applyInPandas(check, "a long, b long"))
        forget(pairs, need)
        return links

    group_of = F.pmod(F.xxhash64(F.least("blk_a", "blk_b"), F.greatest("blk_a", "blk_b")), F.lit(groups))
    links, roots = None, None

    def labelled():
        if roots is None:
            return postings.withColumn("root", F.col("doc"))
        return postings.join(roots.withColumnRenamed("node", "doc"), "doc", "left").withColumn("root", F.coalesce("root", "doc"))

    def packed(it):
        for pdf in it:
            pdf["bs"] = [int(b).to_bytes(8, "little", signed=True) for b in pdf.pop("b")]
            yield pdf

    for step in range(2):
        now = labelled()
        me = F.struct("doc", "root", "n", "l", "blk")
        hubs = now.groupBy("tok").agg((F.min_by(me, "doc") if step == 0 else F.min_by(me, F.struct(F.xxhash64("doc"), "doc"))).alias("hub"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").select("tok", "hub")
        star = now.join(hubs, "tok").where("root <> hub.root and 100 * n >= hub.n * {0} and 100 * hub.n >= n * {0}".format(percent))
        star = star.select(F.col("hub.blk").alias("blk_a"), F.col("blk").alias("blk_b"), F.col("hub.doc").alias("a"), F.col("doc").alias("b"), F.least("l", "hub.l").alias("l"))
        star = star.groupBy("blk_a", "blk_b", "a", "b", "l").count().where("count >= l").select(group_of.alias("g"), "a", "b")
        star = star.mapInPandas(packed, "g long, a long, bs binary")
        found = verified(star)
        links = found if links is None else links.unionByName(found)
        roots = stored(near_roots(links))

    # all pairs of a posting list in different components, block by block
    now = labelled()
    mixed = stored(now.groupBy("tok").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.count("*").alias("df")).where("lo < hi").select("tok", "df"))
    many = pair_groups(mixed, groups)
    now = now.join(mixed, "tok").withColumn("i", _blocks("df"))
    now = now.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.ceil(F.col("df") / BLOCK) - 1))).withColumn("g", F.pmod(F.xxhash64("tok", F.least("i", "j"), F.greatest("i", "j")), F.lit(many)))

    def block_pairs(rows: pd.DataFrame) -> pd.DataFrame:
        found = []
        rows = rows.assign(lo=rows[["i", "j"]].min(axis=1), hi=rows[["i", "j"]].max(axis=1)).sort_values(["tok", "lo", "hi", "doc"], kind="stable")
        keys = rows[["tok", "lo", "hi"]].to_numpy()
        cut = np.flatnonzero(np.concatenate([[True], (keys[1:] != keys[:-1]).any(1), [True]]))
        doc, root, n, l, blk, i = (rows[c].to_numpy(np.int64) for c in ("doc", "root", "n", "l", "blk", "i"))
        for s, e in zip(cut[:-1], cut[1:], strict=True):
            lo, hi = keys[s, 1], keys[s, 2]
            for x in range(s, e):
                if i[x] != lo:
                    continue
                y = np.arange(x + 1, e) if lo == hi else np.arange(s, e)[i[s:e] == hi]
                y = y[(root[y] != root[x]) & (100 * n[y] >= percent * n[x]) & (100 * n[x] >= percent * n[y]) & (doc[y] != doc[x])]
                if len(y):
                    # the blocks of two documents differ from list to list: the smaller document always stands first
                    first = doc[y] > doc[x]
                    found.append(np.stack([np.where(first, doc[x], doc[y]), np.where(first, blk[x], blk[y]), np.where(first, doc[y], doc[x]), np.where(first, blk[y], blk[x]), np.minimum(l[y], l[x])], 1))
        if not found:
            return pd.DataFrame(columns=["a", "blk_a", "packed"])
        pairs = np.concatenate(found)
        pairs = pairs[np.argsort(pairs[:, 0], kind="stable")]
        cut = np.flatnonzero(np.concatenate([[True], pairs[1:, 0] != pairs[:-1, 0], [True]]))
        return pd.DataFrame([(int(pairs[s, 0]), int(pairs[s, 1]), np.ascontiguousarray(pairs[s:e, 2:]).tobytes()) for s, e in zip(cut[:-1], cut[1:], strict=True)], columns=["a", "blk_a", "packed"])

    def enough(rows: pd.DataFrame) -> pd.DataFrame:
        out = []
        for (a, blk_a), part in rows.groupby(["a", "blk_a"]):
            got = np.concatenate([np.frombuffer(x, np.int64).reshape(-1, 3) for x in part["packed"]])
            pair, count = np.unique(got, axis=0, return_counts=True)
            pair = pair[count >= pair[:, 2]]
            for blk_b in np.unique(pair[:, 1]):
                out.append((int(blk_a), int(blk_b), int(a), pair[pair[:, 1] == blk_b, 0].tobytes()))
        return pd.DataFrame(out, columns=["blk_a", "blk_b", "a", "bs"])

    pairs = now.select("g", "tok", "i", "j", "doc", "root", "n", "l", "blk").groupBy("g").applyInPandas(block_pairs, "a long, blk_a long, packed binary")
    pairs = pairs.withColumn("h", F.pmod(F.xxhash64("a"), F.lit(many))).groupBy("h").applyInPandas(enough, "blk_a long, blk_b long, a long, bs binary").withColumn("g", group_of)
    roots = stored(components(links.unionByName(verified(pairs)), spark))
    forget(postings, mixed, *known)

    classes = reps.join(roots, reps["doc"] == roots["node"], "left").select(F.col("sig").alias("__sig"), F.coalesce("root", "doc").alias("root"))
    out = rows.join(classes, F.when(F.col("n") > 0, F.col("sig")) == F.col("__sig"), "left")
    return out.select("doc", "sig", "n", F.when(F.col("doc").isNull(), F.lit(None)).otherwise(F.coalesce("root", "doc")).alias("root"))


def _similar(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    if len(x) > len(y):
        x, y = y, x
    if 100 * len(x) < percent * len(y) or not len(x):
        return False
    at = np.minimum(np.searchsorted(y, x), len(y) - 1)
    shared = int((y[at] == x).sum())
    return 100 * shared >= percent * (len(x) + len(y) - shared)


def near_roots(links: DataFrame) -> DataFrame:
    """(node, root): a smaller node that is known to be connected, followed once more. Any known link may be used to skip
    pairs, so these need not be the components yet; the stars of the smallest hubs are whole after this."""
    first = links.select(F.greatest("a", "b").alias("node"), F.least("a", "b").alias("up")).groupBy("node").agg(F.min("up").alias("up"))
    again = first.select(F.col("node").alias("up"), F.col("up").alias("top"))
    return first.join(again, "up", "left").select("node", F.coalesce("top", "up").alias("root"))


def keep_one_of_each(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """docs without the rows that are near copies of a row that stays: of each component the smallest doc_id."""
    roots = linked(docs, k, percent).where("doc is not null and doc <> root").select(F.col("doc").alias("__doc")).distinct()
    return docs.join(roots, F.col("doc_id").cast("long") == F.col("__doc"), "left_anti")


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = linked(table(spark, sf_dir, "documents"))
    return done.select(F.col("doc").alias("doc_id"), F.col("n").alias("n_shingles"), F.col("root").alias("component_id"))


SQL = {
    "op10_jaccard_join": r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) >= 3 THEN list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]))
                          WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END AS s FROM w),
c AS (SELECT min(doc_id) AS doc_id, list_sort(s) AS s FROM s WHERE len(s) > 0 GROUP BY list_sort(s)),
e AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM c),
p AS (SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b ON a.g = b.g AND a.doc_id <> b.doc_id
      GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 90 * (a.n + b.n - count(*))),
r AS (SELECT doc_id AS a, doc_id AS b FROM c UNION SELECT r.a, p.b FROM r JOIN p ON r.b = p.a),
m AS (SELECT a, min(b) AS root FROM r GROUP BY a)
SELECT s.doc_id, len(s.s) AS n_shingles, coalesce(m.root, s.doc_id) AS component_id
FROM s LEFT JOIN c ON len(s.s) > 0 AND list_sort(s.s) = c.s LEFT JOIN m ON m.a = c.doc_id"""
}
