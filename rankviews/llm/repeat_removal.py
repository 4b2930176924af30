"""Removal of long repeated byte strings by blockwise suffix buckets over a difference cover.

A string of `length` bytes that starts at two places is found without a suffix array of the whole corpus in memory:

1. Equal texts are merged into chunks of texts (a text that occurs twice is repeated as a whole).
2. Cover sample: positions p with p mod 133 in a perfect difference set of 12 residues. Any two positions have one
   shift below 133 that takes both into the sample, so two equal strings of 200 bytes contain two equal sample windows
   of 200 - 133 + 1 = 68 bytes. Ranking the sample (here: the classes of equal windows, by fingerprint) tells which
   suffixes can tie for long; all others are settled and never enter a bucket.
3. Suffix buckets: the suffixes with long ties are dealt by the fingerprint of their first `length` bytes and one
   bucket is sorted at a time, so memory is bounded by a bucket.

A chunk sends each distinct key once (what it holds twice is known to repeat), so a passage of a third of all
documents costs its bucket one entry a chunk. Texts are range-dealt by the smallest window fingerprint, then digest:
near copies mostly meet in one chunk and send their common strings once, while a large group is cut by digest. Keys are 64-bit fingerprints for the sample (a false tie only costs
work) and 96-bit ones for the decision.

Defined cases: null text counts as empty (0 bytes, digest of the empty string); texts shorter than `length` lose
nothing; repeated rows and ties give the same result for each; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import uuid

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import as_bytes, batches_by_bytes, freed, mix64, scratch_root, stored, table, text_bytes
from .exact_dedup import with_digest

PERIOD = 133
#: The perfect difference set modulo 133; each residue but 0 is the difference of one ordered pair.
COVER = (1, 10, 11, 13, 27, 31, 68, 75, 83, 110, 115, 121)
CHUNK_BYTES, PART_BYTES, BUCKET_BYTES = 2 << 20, 24 << 20, 6 << 20
MULTIPLIER, CHECKER = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def is_difference_cover(cover, period: int) -> bool:
    return {(a - b) % period for a in cover for b in cover} == set(range(period))


def _inverse(x: np.uint64) -> np.uint64:
    y = int(x)
    for _ in range(6):
        y = y * (2 - int(x) * y) % (1 << 64)
    return np.uint64(y)


class Windows:
    """Fingerprints of windows of one buffer, from prefix sums of b[i] * m^i modulo 2^64."""

    def __init__(self, data: np.ndarray, multiplier: np.uint64 = MULTIPLIER):
        n = len(data)
        values = mix64(np.arange(1, 257, dtype=np.uint64) * multiplier)[data]
        power = np.full(n + 1, multiplier, np.uint64)
        power[0] = 1
        np.multiply.accumulate(power, out=power)
        values *= power[:n]
        self.sums = np.zeros(n + 1, np.uint64)
        np.add.accumulate(values, out=self.sums[1:])
        power[1:] = _inverse(multiplier)
        np.multiply.accumulate(power, out=power)
        self.undo = power

    def at(self, start: np.ndarray, width: int) -> np.ndarray:
        return mix64((self.sums[start + width] - self.sums[start]) * self.undo[start])


class Chunk:
    """Texts of a chunk in one buffer; offsets has the ends of each text."""

    def __init__(self, blob: bytes, lengths: np.ndarray, copies: np.ndarray, length: int):
        self.data = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob, max_output_size=int(lengths.sum()) + 1), np.uint8)
        self.lengths, self.copies, self.length = lengths, copies, length
        self.ends = np.cumsum(lengths)
        self.starts = self.ends - lengths
        self.width = length - PERIOD + 1
        self.windows = Windows(self.data)

    def _inside(self, at: np.ndarray, width: int) -> np.ndarray:
        return at[at + width <= self.ends[np.searchsorted(self.ends, at, side="right")]]

    def sample(self) -> np.ndarray:
        """Cover positions (relative to the buffer, as a suffix array has them) whose window stays in its text."""
        base = np.arange(0, len(self.data), PERIOD)[:, None] + np.array(COVER)[None, :]
        base = base.ravel()
        base = base[base + self.width <= len(self.data)]
        base = self._inside(base, self.width) if len(base) else base
        return base[self.lengths[np.searchsorted(self.ends, base, side="right")] >= self.length] if len(base) else base

    def sample_keys(self, at):
        return _distinct(self.windows.at(at, self.width), None)

    def string_keys(self, at):
        if not hasattr(self, "check"):
            self.check = Windows(self.data, CHECKER)
        return _distinct(self.windows.at(at, self.length), self.check.at(at, self.length).astype(np.uint32))


def _distinct(key, check):
    """Distinct keys in order, the class of each position, and which classes occur twice here already."""
    order = np.argsort(key, kind="stable") if check is None else np.lexsort((check, key))
    k = key[order]
    new = np.ones(len(k), bool)
    new[1:] = k[1:] != k[:-1]
    if check is not None:
        c = check[order]
        new[1:] |= c[1:] != c[:-1]
    of = np.empty(len(k), np.int64)
    of[order] = np.cumsum(new) - 1
    return k[new], None if check is None else c[new], of, np.bincount(of, minlength=int(new.sum())) > 1


def _packets(chunk: int, kind: int, keys, check, twice, buckets: int):
    """One row for each bucket: the chunk's distinct keys that fall there, in order."""
    if not len(keys):
        return
    bucket = (keys >> np.uint64(40)).astype(np.int64) % buckets
    order = np.argsort(bucket, kind="stable")
    cut = np.searchsorted(bucket[order], np.arange(buckets + 1))
    for b in np.flatnonzero(np.diff(cut)):
        rows = order[cut[b] : cut[b + 1]]
        yield {"chunk": chunk, "bucket": int(b), "kind": kind, "key": keys[rows].tobytes(), "check": None if check is None else check[rows].tobytes(), "twice": np.packbits(twice[rows]).tobytes()}


PACKET = "chunk long, bucket int, kind int, key binary, check binary, twice binary"
REPLY = "chunk long, bucket int, kind int, n int, hit binary"


def _sort_bucket(rows: pd.DataFrame) -> pd.DataFrame:
    """One suffix bucket: which keys occur in two places of the corpus."""
    out = []
    for kind, part in rows.groupby("kind"):
        sizes = [len(x) // 8 for x in part["key"]]
        key = np.concatenate([np.frombuffer(x, np.uint64) for x in part["key"]])
        check = np.concatenate([np.frombuffer(x, np.uint32) for x in part["check"]]) if kind else None
        _, _, of, shared = _distinct(key, check)
        twice = np.concatenate([np.unpackbits(np.frombuffer(x, np.uint8))[:n] for x, n in zip(part["twice"], sizes, strict=True)]).astype(bool)
        shared[of[twice]] = True
        hit, ends = shared[of], np.cumsum(sizes)
        out += [{"chunk": c, "bucket": b, "kind": kind, "n": n, "hit": np.packbits(hit[e - n : e]).tobytes()} for c, b, n, e in zip(part["chunk"], part["bucket"], sizes, ends, strict=True) if hit[e - n : e].any()]
    return pd.DataFrame(out, columns=["chunk", "bucket", "kind", "n", "hit"])


def _answers(replies: pd.DataFrame, kind: int, keys: np.ndarray, buckets: int) -> np.ndarray:
    """Which of the chunk's distinct keys are repeated somewhere, from the bucket replies."""
    hit = np.zeros(len(keys), bool)
    if len(keys) and len(replies):  # an empty side of a cogroup comes without columns
        bucket = (keys >> np.uint64(40)).astype(np.int64) % buckets
        order = np.argsort(bucket, kind="stable")
        cut = np.searchsorted(bucket[order], np.arange(buckets + 1))
        for r in replies[replies["kind"] == kind].itertuples():
            hit[order[cut[r.bucket] : cut[r.bucket + 1]]] = np.unpackbits(np.frombuffer(r.hit, np.uint8))[: r.n].astype(bool)
    return hit


def _load(row, length):
    return Chunk(row.blob, np.frombuffer(row.lengths, np.int64), np.frombuffer(row.copies, np.int64), length)


def _suspects(chunk: Chunk, sample: np.ndarray, hit: np.ndarray) -> np.ndarray:
    """Starts of strings that hold a sample window of a class of two or more: only they can tie for long."""
    n = len(chunk.data)
    mark = np.zeros(n + 1, np.int32)
    hot = sample[hit]
    np.add.at(mark, np.maximum(hot - PERIOD + 1, 0), 1)
    np.add.at(mark, np.minimum(hot + 1, n), -1)
    at = np.flatnonzero(np.cumsum(mark[:n]) > 0)
    return chunk._inside(at[at + chunk.length <= n], chunk.length) if len(at) else at


def _smallest(text: bytes, width: int) -> int:
    data = np.frombuffer(text, np.uint8)
    return int(Windows(data).at(np.arange(max(0, len(data) - width) + 1), min(width, len(data))).min() >> np.uint64(1))


PARTS = pa.schema([("low", pa.int64()), ("sha", pa.binary()), ("text", pa.binary()), ("n", pa.int64())])


def remove_repeats(docs: DataFrame, length: int = 200) -> DataFrame:
    """Per distinct text: sha (of the text), n_bytes, n_removed, n_spans, kept (the bytes that stay), spans.

    spans is an array of (from, upto) byte offsets of the maximal removed runs.
    """
    if length < PERIOD + 16:
        raise ValueError("the difference cover needs strings of at least 149 bytes")
    spark = docs.sparkSession
    total = text_bytes(docs)
    buckets = 1 + int(total * 1.1) // BUCKET_BYTES

    def collapse(it):  # equal texts of a batch meet here, before the shuffle
        for batch in it:
            count: dict[bytes, int] = {}
            for t in as_bytes(batch.column(0)):
                count[t] = count.get(t, 0) + 1
            texts = list(count)
            for a, b in batches_by_bytes(texts):
                yield pa.RecordBatch.from_pydict({"low": [_smallest(t, length - PERIOD + 1) for t in texts[a:b]], "sha": [hashlib.sha256(t).digest() for t in texts[a:b]], "text": texts[a:b], "n": [count[t] for t in texts[a:b]]}, schema=PARTS)

    def build(it):
        from pyspark import TaskContext

        made, sha, texts, copies, size = TaskContext.get().partitionId() << 24, [], [], [], 0

        def chunk():
            return pd.DataFrame([{"chunk": made, "sha": b"".join(sha), "lengths": np.array([len(t) for t in texts], np.int64).tobytes(), "copies": np.array(copies, np.int64).tobytes(), "blob": zstandard.ZstdCompressor(level=1).compress(b"".join(texts))}])

        for pdf in it:
            for s, t, n in zip(pdf["sha"], pdf["text"], pdf["n"], strict=True):
                if sha and s == sha[-1]:
                    copies[-1] += n
                    continue
                if texts and size + len(t) > CHUNK_BYTES:
                    yield chunk()
                    made, sha, texts, copies, size = made + 1, [], [], [], 0
                sha.append(s)
                texts.append(t)
                copies.append(n)
                size += len(t)
        if texts:
            yield chunk()

    source = docs.select("text").mapInArrow(freed(collapse), "low long, sha binary, text binary, n long")
    source = source.repartitionByRange(1 + total // PART_BYTES, "low", "sha").sortWithinPartitions("low", "sha")
    # bucketed by chunk: the two later passes bring small replies to the texts and don't move the texts
    name = f"rankviews_chunks_{uuid.uuid4().hex}"
    chunks = source.mapInPandas(freed(build), "chunk long, sha binary, lengths binary, copies binary, blob binary")
    chunks.write.bucketBy(min(10_000, 2 + total // PART_BYTES), "chunk").option("path", f"{scratch_root(spark)}/{name}").saveAsTable(name)
    store = spark.table(name)

    def rank_sample(it):
        for pdf in it:
            for row in pdf.itertuples():
                c = _load(row, length)
                keys, _, _, twice = c.sample_keys(c.sample())
                yield pd.DataFrame([*_packets(row.chunk, 0, keys, None, twice, buckets)], columns=["chunk", "bucket", "kind", "key", "check", "twice"])

    first = stored(store.select("chunk", "lengths", "copies", "blob").mapInPandas(freed(rank_sample), PACKET).groupBy("bucket").applyInPandas(_sort_bucket, REPLY))

    def state(row, replies):
        c = _load(row, length)
        sample = c.sample()
        keys, _, of, _ = c.sample_keys(sample)
        return c, _suspects(c, sample, _answers(replies, 0, keys, buckets)[of])

    def deal_suffixes(left: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        out = []
        for row in left.itertuples():
            c, at = state(row, replies)
            keys, check, _, twice = c.string_keys(at)
            out += _packets(row.chunk, 1, keys, check, twice, buckets)
        return pd.DataFrame(out, columns=["chunk", "bucket", "kind", "key", "check", "twice"])

    second = stored(store.select("chunk", "lengths", "copies", "blob").groupBy("chunk").cogroup(first.groupBy("chunk")).applyInPandas(deal_suffixes, PACKET).groupBy("bucket").applyInPandas(_sort_bucket, REPLY))

    def cut(left: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        out = []
        for row in left.itertuples():
            c, at = state(row, replies)
            keys, _, of, _ = c.string_keys(at)
            start = at[_answers(replies, 1, keys, buckets)[of]]
            whole = (c.copies > 1) & (c.lengths >= length)
            mark = np.zeros(len(c.data) + 1, np.int32)
            mark[start] += 1
            mark[start + length] -= 1
            np.add.at(mark, c.starts[whole], 1)
            np.add.at(mark, c.ends[whole], -1)
            gone = np.cumsum(mark[:-1]) > 0
            for i, (a, b) in enumerate(zip(c.starts.tolist(), c.ends.tolist(), strict=True)):
                g = gone[a:b]
                edge = np.flatnonzero(np.diff(np.concatenate([[0], g.view(np.int8), [0]])))
                out.append({"sha": row.sha[32 * i : 32 * i + 32], "n_bytes": b - a, "n_removed": int(g.sum()), "n_spans": len(edge) // 2, "kept": c.data[a:b][~g].tobytes() if len(edge) else c.data[a:b].tobytes(), "spans": [{"from": int(x), "upto": int(y)} for x, y in zip(edge[::2], edge[1::2], strict=True)]})
        return pd.DataFrame(out, columns=["sha", "n_bytes", "n_removed", "n_spans", "kept", "spans"])

    done = store.groupBy("chunk").cogroup(first.unionByName(second).groupBy("chunk"))
    return done.applyInPandas(cut, "sha binary, n_bytes long, n_removed long, n_spans long, kept binary, spans array<struct<from: long, upto: long>>")


def op9_repeat_removal(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    done = remove_repeats(docs).select(F.lower(F.hex("sha")).alias("sha"), "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
    return with_digest(docs, "sha", ("doc_id",), fold=False).join(done, "sha").drop("sha")


SQL: dict[str, str] = {}
