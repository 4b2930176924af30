"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming search, exact verification.

Texts are cut into words (lower-cased runs of letters and digits) and five-word shingles. Around every place where a
document shares a shingle with an item, the window of the item's own size is taken at the alignment that the shared
shingle gives, and fingerprinted: 64 signed sums of its shingle hashes. A pair of similarity 0.8 shares most of its
shingles, so every such pair has windows there; documents without any benchmark shingle are settled at once.
Fingerprints are searched in a multi-index: 8 blocks of 8 bits, each probed with all values within two bits; by the
pigeonhole principle this finds every item fingerprint within 23 bits (a pair of similarity 0.8 differs in 10 bits
on average). Candidates are verified by the exact weighted
Jaccard similarity of the two shingle multisets (a shingle weighs as often as it occurs).

The items are the query side: their index goes to the executors, with a check of its size (MAX_INDEX_BYTES); a larger
benchmark is searched in blocks of items that fit, each over all documents.

Defined cases: null or empty texts are clean; items shorter than five words form one shingle of all their words; items
without words, and rows of the benchmark without an item_id, match nothing; an item_id with several texts matches by any
of them and is told for each; of an item's windows the most similar, then first one is told; repeated rows and null
doc_ids count each; an empty benchmark leaves all clean.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import freed, mix64, slices, stored, table

SHINGLE, SIMILARITY = 5, 0.8
RADIUS, BLOCKS = 23, 8
MAX_INDEX_BYTES = 64 << 20
#: Words whose hashes a worker remembers.
KNOWN_WORDS = 60_000
WORD = re.compile(r"[^\W_]+")


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


def shingle_hashes(words: list[str], known: dict, k: int = SHINGLE) -> np.ndarray:
    """64-bit fingerprints of the shingles at each word; one for the whole of a shorter text."""
    for w in set(words).difference(known):
        known[w] = xxhash.xxh64_intdigest(w)
    flat = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
    k = min(k, len(flat))
    if not k:
        return flat
    h = mix64(flat + np.uint64(k))
    n = len(flat)
    for j in range(1, k):
        h[: n - j] = mix64(h[: n - j] * np.uint64(31) + flat[j:])
    return h[: n - k + 1]


def simhash(h: np.ndarray) -> np.uint64:
    bits = np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1).astype(np.int32)
    return np.packbits(2 * bits.sum(0) > len(h)).view("<u8")[0]


class HammingIndex:
    """All indexed fingerprints within RADIUS bits of a query, from BLOCKS tables of one byte each."""

    def __init__(self, prints: np.ndarray):
        self.prints = prints.astype(np.uint64)
        blocks = self.prints.view(np.uint8).reshape(-1, 8)
        self.tables = [[[] for _ in range(256)] for _ in range(BLOCKS)]
        near = [v for v in range(256) if v.bit_count() <= 2]  # a distance of 23 leaves a block with at most two differing bits
        for i, row in enumerate(blocks):
            for b, v in enumerate(row):
                for flip in near:
                    self.tables[b][v ^ flip].append(i)
        self.tables = [[np.array(x, np.int64) for x in t] for t in self.tables]

    def within(self, one: np.uint64) -> np.ndarray:
        parts = np.array([one], np.uint64).view(np.uint8)
        found = np.unique(np.concatenate([self.tables[b][v] for b, v in enumerate(parts)]))
        return found[np.bitwise_count(self.prints[found] ^ one) <= RADIUS]


class Benchmark:
    """Index of benchmark items."""

    def __init__(self, items: list[tuple[int, str | None]]):
        known: dict = {}
        kept = [(i, words_of(t)) for i, t in sorted(items, key=lambda x: x[0])]
        kept = [(i, w) for i, w in kept if w]
        self.ids = [i for i, _ in kept]
        self.size = np.array([len(w) for _, w in kept], np.int64)
        self.hashes = [shingle_hashes(w, known) for _, w in kept]
        self.bags = [Counter(h.tolist()) for h in self.hashes]
        self.index = HammingIndex(np.array([simhash(h) for h in self.hashes], np.uint64)) if kept else None
        rows = [(h, i, o) for i, hs in enumerate(self.hashes) for o, h in enumerate(hs.tolist())]
        rows.sort()
        self.shingle = np.array([r[0] for r in rows], np.uint64)
        self.item = np.array([r[1] for r in rows], np.int64)
        self.offset = np.array([r[2] for r in rows], np.int64)
        self.short = {int(k) for k in self.size[self.size < SHINGLE]}

    def matches(self, text: str | None, known: dict, similarity: float = SIMILARITY) -> list[tuple[int, float, int, int]]:
        """(item_id, similarity, first word, words) of each item found in a text, at its best window."""
        if self.index is None:
            return []
        words = words_of(text)
        best: dict[int, tuple[float, int, int]] = {}
        for k in {SHINGLE, *self.short}:
            h = shingle_hashes(words, known, k)
            if len(words) < k or not len(h):
                continue
            lo = np.searchsorted(self.shingle, h)
            hit = np.flatnonzero(self.shingle[np.minimum(lo, len(self.shingle) - 1)] == h)
            if not len(hit):
                continue
            hi = np.searchsorted(self.shingle, h[hit], side="right")
            windows = set()
            for p, a, b in zip(hit.tolist(), lo[hit].tolist(), hi.tolist(), strict=True):
                for r in range(a, b):
                    size = int(self.size[self.item[r]])
                    if min(size, SHINGLE) == k:
                        windows.add((max(0, min(p - int(self.offset[r]), len(words) - size)), size))
            for start, size in sorted(windows):
                part = h[start : start + size - k + 1]
                bag = None
                for i in self.index.within(simhash(part)):
                    if min(int(self.size[i]), SHINGLE) != k:
                        continue
                    bag = bag or Counter(part.tolist())
                    other = self.bags[i]
                    shared = sum(min(c, other[x]) for x, c in bag.items() if x in other)
                    score = shared / (len(part) + len(self.hashes[i]) - shared)
                    if score >= similarity and score > best.get(int(i), (0.0, 0, 0))[0]:
                        best[int(i)] = (score, start, size)
        return [(self.ids[i], s, a, n) for i, (s, a, n) in sorted(best.items())]


def item_blocks(benchmark: DataFrame):
    """Items in blocks whose indexes fit MAX_INDEX_BYTES (about 40 bytes a byte of text, 2,400 an item), one at a time."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where("item_id is not null and text is not null").distinct()
    total, n = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)), F.count("*")).first()
    blocks = 1 + (40 * total + 2400 * n) // MAX_INDEX_BYTES
    for b in range(blocks):
        yield [tuple(r) for r in items.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == b).collect()], b == blocks - 1


HIT = [("item_id", pa.int64()), ("similarity", pa.float64()), ("first_word", pa.int64()), ("n_words", pa.int64())]
HITS = "array<struct<item_id: long, similarity: double, first_word: long, n_words: long>>"


def contaminated(docs: DataFrame, benchmark: DataFrame, name: str = "hits") -> DataFrame:
    """docs with one more column: the items found in each text. A column of docs that has its name is replaced.

    A benchmark of several blocks takes a pass a block; what a pass found is written before the next index is sent.
    """
    spark, columns = docs.sparkSession, [c for c in docs.columns if c != name]
    at, own = columns.index("text"), "__hits"
    out = docs.select(*columns, F.array().cast(HITS).alias(own))
    schema = out.schema
    for items, last in item_blocks(benchmark):
        index = spark.sparkContext.broadcast(Benchmark(items))

        def run(it, index=index):
            known: dict = {}
            for batch in it:
                for a, b in slices(batch.column(at)):
                    if len(known) > KNOWN_WORDS:
                        known.clear()
                    part = batch.slice(a, b - a)
                    found = [index.value.matches(t, known) for t in part.column(at).to_pylist()]
                    hits = [sorted([*before, *(dict(zip([n for n, _ in HIT], x, strict=True)) for x in now)], key=lambda x: x["item_id"]) for before, now in zip(part.column(-1).to_pylist(), found, strict=True)]
                    yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(hits, pa.list_(pa.struct(HIT)))], schema.fieldNames())

        out = out.mapInArrow(freed(run), schema)
        if not last:
            out = stored(out)
            index.unpersist()
    return out.withColumnRenamed(own, name)


def keep_clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs without the rows that hold a benchmark item, with all their columns."""
    return contaminated(docs, benchmark, "__found").where(F.size("__found") == 0).drop("__found")


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = contaminated(docs, table(spark, sf_dir, "benchmark"))
    top = F.array_max(F.transform("hits", lambda x: x["similarity"]))
    return found.select("doc_id", (F.size("hits") > 0).alias("contaminated"), F.size("hits").cast("long").alias("n_items"), F.transform("hits", lambda x: x["item_id"]).alias("item_ids"), F.coalesce(top, F.lit(0.0)).alias("similarity"))


SQL: dict[str, str] = {}
