"""Language-model scoring by partial matching over bytes, with a smoothed unigram measure beside it.

The trie holds every byte context of up to ORDER bytes of the training texts with the counts of the bytes that follow
(counted over all of them). A byte is coded in the longest known context; if it never followed there, an escape is
coded (estimated by the number of distinct followers) and the next shorter context is tried without the bytes already
excluded, down to a uniform choice among the bytes never excluded. In a pretrained trie a byte that follows a long
context also follows its suffixes, so exclusion only subtracts what the longer node holds; every (node, byte) cost is
then a fixed number and the whole walk folds into one number for each gram (ORDER bytes of context, next byte). Each
text ends with an end symbol (byte 255, which UTF-8 never uses).

No context is dropped: the trie is a table of gram counts in buckets by the last two bytes of the context, so all
suffixes of two bytes or more of a context lie in its own bucket, and the counts after no byte and after one byte (at
most 65,536 byte pairs) go to every bucket. Each chunk of documents sends its distinct grams to the buckets and gets
their costs back. `Trie` is the dense form of one small trie in memory, `adaptive_bits` the plain adaptive form for
single texts.

Defined cases: null text counts as empty (one end symbol, one token); a null doc_id is in training (its remainder is
null); no training row: uniform bytes, and the base score is computed with N = V = 0; repeated rows count each.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import batches_by_bytes, chunk_store, chunk_texts, freed, mix64, stored, table, text_bytes

ORDER = 5
END = 255
#: Each follower of a context gives this part of one count to the escape.
DISCOUNT = 0.5
CHUNK_BYTES = 4 << 20
ALPHA = 0.1


def joined(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All texts in one buffer, each followed by END and preceded by it (the start looks like the end before)."""
    data = np.frombuffer(b"\xff" + b"".join(t + b"\xff" for t in texts), np.uint8)
    return data, np.cumsum([len(t) + 1 for t in texts])


def gram_keys(texts: list[bytes], order: int = ORDER) -> np.ndarray:
    """Packed (context bytes up to the text's start, symbol) gram of order+1 bytes at each byte and end of the texts."""
    data, ends = joined(texts)
    n = len(data) - 1
    offset = np.arange(n) - np.repeat(np.concatenate([[0], ends[:-1]]), np.diff(np.concatenate([[0], ends])))
    key = data[1:].astype(np.uint64)
    for k in range(1, order + 1):
        before = np.full(n, END, np.uint64)  # bytes before the text are taken as END, so every context is full
        before[k:] = data[1 : n - k + 1]
        key |= np.where(offset >= k, before, np.uint64(END)) << np.uint64(8 * k)
    return key


def gram_counts(texts: list[bytes], order: int = ORDER) -> tuple[np.ndarray, np.ndarray]:
    """The distinct grams and their counts."""
    return np.unique(gram_keys(texts, order), return_counts=True)


class Trie:
    """A pretrained trie as arrays: child[node, older byte] walks to longer contexts, cost[node, byte] in log10.

    grams (context bytes, then symbol, packed) are already cut to their longest kept context; depth is its length;
    contexts[k] has the kept contexts of k bytes, sorted.
    """

    def __init__(self, grams, depth, counts, contexts, order):
        order_ok = [np.zeros(1, np.uint64)] + [contexts[k] for k in range(1, order + 1)]
        # a context stays only with its suffix (ties at the bound may cut one)
        for k in range(2, order + 1):
            a = order_ok[k]
            suffix = a & np.uint64((1 << (8 * (k - 1))) - 1)
            order_ok[k] = a[np.isin(suffix, order_ok[k - 1])]
        sizes = [len(o) for o in order_ok]
        first = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        nodes = int(first[-1])
        # bytes that never occur in training cost the same everywhere and share the last column
        known = [grams & np.uint64(255), *((c >> np.uint64(8 * i)) & np.uint64(255) for k, c in enumerate(order_ok) for i in range(k))]
        used = np.unique(np.concatenate([np.unique(x) for x in known])).astype(np.int64)
        width = len(used) + 1
        self.column = np.full(256, width - 1, np.int64)
        self.column[used] = np.arange(width - 1)
        self.weight = np.ones(width)
        self.weight[-1] = 256 - len(used)
        self.child = np.full((nodes, width), -1, np.int32)
        table_ = np.zeros((nodes, width))
        parent = np.zeros(nodes, np.int64)
        symbol = self.column[(grams & np.uint64(255)).astype(np.int64)]
        for k in range(order + 1):
            ctx = (grams >> np.uint64(8)) & np.uint64((1 << (8 * k)) - 1) if k else np.zeros(len(grams), np.uint64)
            if not sizes[k]:
                continue
            at = np.minimum(np.searchsorted(order_ok[k], ctx), sizes[k] - 1)
            ok = (order_ok[k][at] == ctx) & (depth >= k)
            np.add.at(table_, (first[k] + at[ok], symbol[ok]), counts[ok])
            if k:
                shorter = order_ok[k] & np.uint64((1 << (8 * (k - 1))) - 1)
                up = first[k - 1] + np.searchsorted(order_ok[k - 1], shorter)
                parent[first[k] : first[k + 1]] = up
                self.child[up, self.column[(order_ok[k] >> np.uint64(8 * (k - 1))).astype(np.int64)]] = np.arange(first[k], first[k + 1])
        seen = table_ > 0
        self.cost = np.empty((nodes, width), np.float32)
        for a in range(0, nodes, 2048):
            v = np.arange(a, min(a + 2048, nodes))
            self.cost[v] = self._excluding(v, np.zeros((len(v), width), bool), table_, seen, parent)
        self.nodes, self.order = nodes, order

    def _excluding(self, node, excluded, table_, seen, parent):
        """log10 chance of each byte at `node` (and below it) when `excluded` bytes can't come."""
        out = np.zeros(excluded.shape)
        carried = np.zeros(len(node))
        node, gone, open_ = node.copy(), excluded.copy(), np.ones(len(node), bool)
        done = excluded.copy()
        while open_.any():
            counts = np.where(gone, 0.0, table_[node])
            here = seen[node] & ~gone
            total, distinct = counts.sum(1), here.sum(1)
            none = distinct == 0
            with np.errstate(divide="ignore", invalid="ignore"):
                p = np.log10((counts - DISCOUNT) / total[:, None])
                esc = np.log10(DISCOUNT * distinct / total)
            rest = ~(gone | here) @ self.weight
            last = rest == 0
            with np.errstate(divide="ignore", invalid="ignore"):
                p = np.where((last & ~none)[:, None], np.log10(counts / total[:, None]), p)
            put = here & ~done & open_[:, None]
            out[put] = (carried[:, None] + p)[put]
            done |= put
            carried = np.where(none | ~open_, carried, carried + np.nan_to_num(esc, nan=0.0, neginf=0.0))
            gone |= here
            root = node == 0
            finish = open_ & root
            if finish.any():
                left = ~gone & finish[:, None] & ~done
                size = np.maximum(left @ self.weight, 1)
                out[left] = np.broadcast_to((carried - np.log10(size))[:, None], out.shape)[left]
                done |= left
            open_ &= ~root
            node = np.where(open_, parent[node], node)
        return out

    def score(self, texts: list[bytes]) -> np.ndarray:
        """log10 probability of each whole text and its end."""
        data, ends = joined(texts)
        n = len(data) - 1
        starts = np.concatenate([[0], ends[:-1]])
        offset = np.arange(n) - np.repeat(starts, ends - starts)
        data, child, width = self.column[data], self.child.ravel(), self.child.shape[1]
        node = np.zeros(n, np.int64)
        open_ = np.ones(n, bool)
        for k in range(1, self.order + 1):
            before = np.full(n, self.column[END], np.int64)
            before[k:] = data[1 : n - k + 1]
            before[offset < k] = self.column[END]
            nxt = child.take(node * width + before)
            open_ &= nxt >= 0
            node = np.where(open_, nxt, node)
        cost = self.cost.ravel().take(node * width + data[1:]).astype(np.float64)
        return np.add.reduceat(cost, starts) if len(texts) else np.zeros(0)


def text_scores(texts: list[bytes], price, order: int = ORDER) -> np.ndarray:
    """log10 probability of each whole text and its end, by the price of its grams."""
    _, ends = joined(texts)
    return np.add.reduceat(price[gram_keys(texts, order)].astype(np.float64), np.concatenate([[0], ends[:-1]]))


def adaptive_bits(text: bytes, order: int = ORDER) -> float:
    """Code length in bits of one text and its end by the adaptive model that starts empty."""
    nodes: dict[bytes, Counter] = {}
    bits, past = 0.0, b""
    for s in [*text, END]:
        gone: set[int] = set()
        found = None
        for k in range(min(order, len(past)), -1, -1):
            here = nodes.get(past[len(past) - k :])
            if not here:
                continue
            open_ = {c: m for c, m in here.items() if c not in gone}
            total, distinct = sum(open_.values()), len(open_)
            if not distinct:
                continue
            last = len(gone) + distinct == 256
            if s in open_:
                found = open_[s] / total if last else (open_[s] - DISCOUNT) / total
                break
            bits -= np.log2(DISCOUNT * distinct / total)
            gone |= set(open_)
        bits -= np.log2(found if found else 1 / (256 - len(gone)))
        for k in range(min(order, len(past)) + 1):
            nodes.setdefault(past[len(past) - k :], Counter())[s] += 1
        past = (past + bytes([s]))[-order:] if order else b""
    return float(bits)


GRAM_BUCKETS, BUCKET_BYTES, FAN_IN = 64, 1 << 30, 64
#: About so many bytes of documents ask one copy of the trie.
PART_BYTES = 256 << 20


def _last(k: int) -> np.uint64:
    return np.uint64((1 << (8 * k)) - 1)


class GramCosts:
    """All grams of some contexts, cut to every length, and what a byte costs after them.

    `pairs` has the counts of (byte before, symbol) over the whole corpus. A node keeps the count of its followers,
    their number, and the count that its followers have in the next shorter context: that is what exclusion subtracts.
    """

    def __init__(self, grams: np.ndarray, counts: np.ndarray, pairs: tuple[np.ndarray, np.ndarray], order: int = ORDER):
        self.order, self.levels = order, []
        for k in range(order + 1):
            source, weight = pairs if k < 2 else (grams, counts)
            g, of = np.unique(source & _last(k + 1), return_inverse=True)
            n = np.bincount(of, weight, len(g))
            ctx, first = np.unique(g >> np.uint64(8), return_index=True)
            total, shared = (np.add.reduceat(x, first) if len(g) else np.zeros(0) for x in (n, self._shorter(g, k) if k else n))
            self.levels.append((g, n, ctx, total, np.diff(first, append=len(g)), shared))

    def _shorter(self, g: np.ndarray, k: int) -> np.ndarray:
        """Count of each gram when its context loses its oldest byte (such a gram always exists)."""
        keys, n = self.levels[k - 1][:2]
        return n[np.searchsorted(keys, g & _last(k))]

    def log10(self, asked: np.ndarray) -> np.ndarray:
        """log10 chance of the symbol of each asked gram of order+1 bytes. UTF-8 never uses all 256 symbols."""
        out = np.zeros(len(asked))
        rest = np.arange(len(asked))  # not coded yet
        gone, lost = np.zeros(len(asked), np.int64), np.zeros(len(asked))  # excluded: bytes, and their count here
        for k in range(self.order, -1, -1):
            g, n, ctx, total, kinds, shared = self.levels[k]
            if not len(g):
                continue
            q = asked[rest]
            node = np.minimum(np.searchsorted(ctx, c := (q >> np.uint64(8)) & _last(k)), len(ctx) - 1)
            known = ctx[node] == c
            gram = np.minimum(np.searchsorted(g, key := q & _last(k + 1)), len(g) - 1)
            here = g[gram] == key
            left, new = total[node] - lost, kinds[node] - gone
            out[rest[here]] += np.log10((n[gram[here]] - DISCOUNT) / left[here])
            escape = known & ~here & (new > 0)
            out[rest[escape]] += np.log10(DISCOUNT * new[escape] / left[escape])
            gone, lost = (np.where(known, x[node], 0)[~here] for x in (kinds, shared))
            rest = rest[~here]
        out[rest] -= np.log10(256 - gone)
        return out


class GramTable:
    """Values by gram: a hashed table; grams that lose their place to another are searched."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.keys, self.values = keys, values
        self.shift = np.uint64(62 - len(keys).bit_length())
        slot = self._slot(keys)
        self.at = np.zeros(1 << (64 - int(self.shift)), np.int32)
        self.at[slot] = np.arange(len(keys), dtype=np.int32)
        out = np.flatnonzero(self.at[slot] != np.arange(len(keys)))
        self.other = out[np.argsort(keys[out])]
        self.other_keys = keys[self.other]

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return (keys * np.uint64(0x9E3779B97F4A7C15)) >> self.shift

    def __getitem__(self, keys: np.ndarray) -> np.ndarray:
        """Every key must be in the table."""
        at = self.at.take(self._slot(keys))
        miss = np.flatnonzero(self.keys.take(at) != keys)
        at[miss] = self.other[np.searchsorted(self.other_keys, keys[miss])]
        return self.values.take(at)


def _pack_grams(g: np.ndarray, n: np.ndarray, buckets: int):
    """(bucket, grams, counts): grams of a bucket share hashes of their last two context bytes; sorted, as differences."""
    bucket = (mix64((g >> np.uint64(8)) & np.uint64(0xFFFF)) % np.uint64(buckets)).astype(np.uint16)
    order = np.argsort(bucket, kind="stable")
    cut = np.searchsorted(bucket[order], np.arange(buckets + 1))
    for b in np.flatnonzero(np.diff(cut)):
        rows = order[cut[b] : cut[b + 1]]
        yield int(b), _pack(g[rows]), _squeeze(n[rows].astype(np.int64).tobytes())


def _pack(g: np.ndarray) -> bytes:
    return _squeeze(np.diff(g, prepend=np.uint64(0)).tobytes())


def _unpack(data: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(_open(data), np.uint64), dtype=np.uint64)


def _merge_grams(grams, counts):
    """The distinct grams of packets with their counts; those that training never saw are left out."""
    g = np.concatenate([_unpack(x) for x in grams])
    n = np.concatenate([np.frombuffer(_open(x), np.int64) for x in counts])
    u, of = np.unique(g, return_inverse=True)
    n = np.bincount(of, n, len(u)).astype(np.int64)
    return u[n > 0], n[n > 0]


def _squeeze(data: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(data)


def _open(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompressobj().decompress(data)


GRAMS = "chunk long, bucket int, grams binary, counts binary"
COSTS = "chunk long, bucket int, grams binary, costs binary"


def chunk_grams(store: DataFrame, size: int, order: int = ORDER) -> DataFrame:
    """The distinct grams of each chunk of a chunk_store, with their counts in its rows in training (GRAMS)."""
    buckets = min(1 << 16, GRAM_BUCKETS + size // BUCKET_BYTES)

    def count(it):
        for pdf in it:
            for row in pdf.itertuples():
                low, keys = [t.lower() for t in chunk_texts(row)], []
                for a, b in batches_by_bytes(low, 1 << 20):
                    own = np.repeat(np.array(row.flags[a:b], np.uint64), [len(t) + 1 for t in low[a:b]])
                    keys.append(gram_keys(low[a:b], order) << np.uint64(1) | own)
                u, n = np.unique(np.concatenate(keys), return_counts=True)
                n[u & np.uint64(1) == 0] = 0
                u >>= np.uint64(1)
                first = np.flatnonzero(np.concatenate([[True], u[1:] != u[:-1]]))
                packets = _pack_grams(u[first], np.add.reduceat(n, first), buckets)
                yield pd.DataFrame([(row.chunk, *p) for p in packets], columns=["chunk", "bucket", "grams", "counts"])

    return stored(store.mapInPandas(freed(count), GRAMS))


def train(grams: DataFrame, size: int) -> DataFrame:
    """The whole trie from chunk_grams over size bytes of text: one packet (bucket, grams, counts) a bucket.

    Packets are merged bucket by bucket, in a tree of FAN_IN for many packets.
    """
    def merge(rows: pd.DataFrame) -> pd.DataFrame:
        u, n = _merge_grams(rows["grams"], rows["counts"])
        return pd.DataFrame([(rows["bucket"].iat[0], rows["part"].iat[0], _pack(u), _squeeze(n.tobytes()))], columns=["bucket", "part", "grams", "counts"])

    trie, width = grams.withColumn("part", F.xxhash64("chunk")).drop("chunk"), size // CHUNK_BYTES + 16
    while True:
        width = -(-width // FAN_IN)
        trie = trie.withColumn("part", F.pmod(F.col("part"), F.lit(width))).groupBy("bucket", "part").applyInPandas(merge, "bucket int, part long, grams binary, counts binary")
        if width == 1:
            break
    return stored(trie.drop("part"))


def byte_pairs(trie: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(byte before, symbol) over all buckets and their counts: at most 65,536 rows come to the driver."""
    def cut(it):
        for pdf in it:
            for row in pdf.itertuples():
                u, of = np.unique((g := _unpack(row.grams)) & _last(2), return_inverse=True)
                yield pd.DataFrame({"pair": u.astype(np.int64), "n": np.bincount(of, np.frombuffer(_open(row.counts), np.int64), len(u)).astype(np.int64)})

    rows = trie.mapInPandas(freed(cut), "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")).toArrow()
    return rows.column("pair").to_numpy().astype(np.uint64), rows.column("n").to_numpy().astype(float)


def gram_costs(grams: DataFrame, trie: DataFrame, size: int, order: int = ORDER) -> DataFrame:
    """The cost of every gram of every chunk (COSTS), from the bucket of the trie that holds its contexts."""
    pairs = byte_pairs(trie)
    parts = 1 + size // PART_BYTES

    def answer(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if left.empty:
            return pd.DataFrame(columns=["chunk", "bucket", "grams", "costs"])
        g, n = _merge_grams(right["grams"], right["counts"]) if len(right) else (np.zeros(0, np.uint64), np.zeros(0))
        known = GramCosts(g, n, pairs, order)
        costs = [_squeeze(known.log10(_unpack(x)).astype(np.float32).tobytes()) for x in left["grams"]]
        return pd.DataFrame({"chunk": left["chunk"], "bucket": left["bucket"], "grams": left["grams"], "costs": costs})

    asked = grams.select("chunk", "bucket", "grams", F.pmod(F.xxhash64("chunk"), F.lit(parts)).alias("part"))
    copies = trie.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))))
    return asked.groupBy("bucket", "part").cogroup(copies.groupBy("bucket", "part")).applyInPandas(answer, COSTS)


def in_training() -> F.Column:
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(10)) != 0, F.lit(True))


def deal_words(words: list[bytes], buckets: int) -> list[tuple[int, list[bytes]]]:
    """Distinct words by bucket, in order."""
    words = sorted(words)
    of = np.fromiter((xxhash.xxh64_intdigest(w) % buckets for w in words), np.int64, len(words))
    order = np.argsort(of, kind="stable")
    cut = np.flatnonzero(np.concatenate([[True], np.diff(of[order]) > 0, [True]])) if len(words) else [0]
    return [(int(of[order[s]]), [words[i] for i in order[s:e]]) for s, e in zip(cut[:-1], cut[1:], strict=True)]


PACKET = "chunk long, bucket int, words binary, counts binary"
REPLY = "chunk long, bucket int, counts binary, total long, kinds long"


def _sum_bucket(rows: pd.DataFrame) -> pd.DataFrame:
    """One bucket of the lexicon: corpus counts of its words, sent back to the chunks that asked."""
    total: Counter = Counter()
    lists = [_open(w).split(b"\n") for w in rows["words"]]
    for words, counts in zip(lists, rows["counts"], strict=True):
        for w, c in zip(words, np.frombuffer(_open(counts), np.int64).tolist(), strict=True):
            total[w] += c
    out = [(c, b, _squeeze(np.array([total[w] for w in words], np.int64).tobytes()), 0, 0) for c, b, words in zip(rows["chunk"], rows["bucket"], lists, strict=True)]
    out.append((None, rows["bucket"].iat[0], None, sum(total.values()), sum(c > 0 for c in total.values())))
    out = pd.DataFrame(out, columns=["chunk", "bucket", "counts", "total", "kinds"])
    return out.astype({"chunk": "Int64"})


def score_documents(docs: DataFrame) -> DataFrame:
    """Per row of docs(doc_id, text): doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    Every chunk of documents sends its distinct words and grams (with their counts in its training rows) to the buckets
    of the lexicon and the trie and gets corpus counts and costs back; neither texts nor single tokens are shuffled.
    """
    source = docs.select(F.col("doc_id").cast("long").alias("id"), in_training().alias("flag"), F.col("text").alias("text"))
    size = text_bytes(docs)
    buckets = 1 + size // CHUNK_BYTES
    store = chunk_store(source, CHUNK_BYTES)
    grams = chunk_grams(store, size)
    costs = gram_costs(grams, train(grams, size), size)

    def ask(it):
        for pdf in it:
            for row in pdf.itertuples():
                count: Counter = Counter()
                other: set = set()
                for t, own in zip(chunk_texts(row), row.flags, strict=True):
                    (count if own else other).update(t.lower().split())
                packets = deal_words(list(other.union(count)), buckets)
                yield pd.DataFrame([(row.chunk, b, _squeeze(b"\n".join(w)), _squeeze(np.array([count.get(x, 0) for x in w], np.int64).tobytes())) for b, w in packets], columns=["chunk", "bucket", "words", "counts"])

    replies = stored(store.mapInPandas(freed(ask), PACKET).groupBy("bucket").applyInPandas(_sum_bucket, REPLY))
    n_words, kinds = replies.where("chunk is null").agg(F.coalesce(F.sum("total"), F.lit(0)), F.coalesce(F.sum("kinds"), F.lit(0))).first()
    n_end = source.where("flag").count()
    n_all, n_kinds = n_words + n_end, kinds + (n_end > 0)
    log = lambda c: np.log10((c + ALPHA) / (n_all + ALPHA * (n_kinds + 1)))

    def score(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = []
        for row in left.itertuples():
            low = [t.lower() for t in chunk_texts(row)]
            split = [t.split() for t in low]
            packets = dict(deal_words(list({w for s in split for w in s}), buckets))
            weight: dict[bytes, tuple] = {}
            for r in right[right["grams"].isna()].itertuples() if len(right) else ():
                c = np.frombuffer(_open(r.counts), np.int64)
                weight.update(zip(packets[r.bucket], zip(log(c).tolist(), (c > 0).tolist(), strict=True), strict=True))
            told = right[right["grams"].notna()]
            price = GramTable(np.concatenate([_unpack(x) for x in told["grams"]]), np.concatenate([np.frombuffer(_open(x), np.float32) for x in told["counts"]]))
            base, known = [], []
            for s in split:
                got = [weight[w] for w in s]
                base.append(sum(x for x, _ in got) + float(log(n_end)))
                known.append(sum(k for _, k in got) + (n_end > 0))
            values = np.concatenate([text_scores(low[a:b], price) for a, b in batches_by_bytes(low, 1 << 20)])
            out.append(pd.DataFrame({"doc_id": pd.array(list(row.ids), "Int64"), "held_out": [not f for f in row.flags], "n_tokens": [len(s) + 1 for s in split], "n_known": known, "train_tokens": n_all, "base_score": base, "score": values}))
        return pd.concat(out) if out else pd.DataFrame(columns=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    answers = replies.where("chunk is not null").select("chunk", "bucket", F.lit(None).cast("binary").alias("grams"), "counts")
    answers = answers.unionByName(costs.withColumnRenamed("costs", "counts"))
    return store.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInPandas(score, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def op3_ppm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"))


SQL: dict[str, str] = {}
