"""Encoding and decoding with a SentencePiece vocabulary: unigram Viterbi over a double-array trie of pieces.

The vocabulary file gives pieces in order of merit (its path is a parameter; nothing is trained). A file of log scores
is used as it is; where the file holds merge ranks instead, the log score of rank r is -log(r + 2), a Zipf prior, and
the white-space runs that the file marks as unreachable rank last. Spaces become the marker U+2581, one marker is put
in front, characters without a piece fall back to their UTF-8 bytes. As no piece goes on after a marker that follows
another character, the best path of a text is the best paths of its words one after the other, so each distinct word of
a slice is solved once, many words at a time in numpy.

Defined cases: null text counts as empty; the empty text has no tokens; a text that itself holds the marker character
decodes to a space there (round_trip is false for it); very long words are solved one by one; repeated rows count each.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import as_bytes, freed, slices, table

MARK = "▁".encode()
WORD = re.compile(rb" *[^ ]+| +")
SLICE_BYTES = 1 << 20
LONG_WORD = 64
CACHE_WORDS = 60_000
#: Words solved at once: a table of their bytes and best ends each.
SOLVED_AT_ONCE = 8_000


def default_vocabulary() -> str:
    from rankviews import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _varint(data: bytes, i: int) -> tuple[int, int]:
    value, shift = 0, 0
    while True:
        b = data[i]
        value |= (b & 127) << shift
        i, shift = i + 1, shift + 7
        if b < 128:
            return value, i


def _fields(data: bytes):
    i = 0
    while i < len(data):
        tag, i = _varint(data, i)
        kind = tag & 7
        if kind == 0:
            value, i = _varint(data, i)
        elif kind == 2:
            size, i = _varint(data, i)
            value, i = data[i : i + size], i + size
        else:
            size = 8 if kind == 1 else 4
            value, i = data[i : i + size], i + size
        yield tag >> 3, value


NORMAL, UNKNOWN, CONTROL, USER, BYTE = 1, 2, 3, 4, 6


def read_vocabulary(data: bytes) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """(pieces, log scores, kinds) of a serialised vocabulary."""
    pieces, scores, kinds, ranks = [], [], [], False
    for number, value in _fields(data):
        if number == 1:
            piece, score, kind = b"", 0.0, NORMAL
            for n, v in _fields(value):
                if n == 1:
                    piece = v
                elif n == 2:
                    score = float(np.frombuffer(v, "<f4")[0])
                elif n == 3:
                    kind = v
            pieces.append(piece)
            scores.append(score)
            kinds.append(kind)
        elif number == 2:
            ranks = any(n == 3 and v == 2 for n, v in _fields(value))
    score, kind = np.array(scores), np.array(kinds)
    if ranks:
        usable = kind == NORMAL
        order = np.argsort(-score[usable], kind="stable")
        rank = np.empty(len(order))
        rank[order] = np.arange(len(order))
        score = np.zeros(len(score))
        score[usable] = -np.log(rank + 2)
    return pieces, score.astype(np.float32).astype(np.float64), kind


class PieceTrie:
    """Double-array trie over the bytes of the normal pieces, with scores and byte pieces."""

    def __init__(self, data: bytes):
        self.pieces, self.score, kind = read_vocabulary(data)
        self.byte_id = np.full(256, -1, np.int32)
        for i in np.flatnonzero(kind == BYTE):
            self.byte_id[int(self.pieces[i][3:5], 16)] = i
        normal = [i for i in np.flatnonzero((kind == NORMAL) | (kind == USER)) if self.pieces[i]]
        if any(MARK in self.pieces[i].lstrip(MARK[:1]).replace(MARK, b"", 0) and not set(re.findall(b"(?:" + MARK + b")+|.", self.pieces[i][_lead(self.pieces[i]) :], re.S)).isdisjoint({MARK}) for i in normal):
            raise ValueError("a piece goes on after an inner white-space marker")
        self.unknown = float(self.score[normal].min()) - 10.0
        self._build(normal)
        text = [bytes([int(p[3:5], 16)]) if k == BYTE else b"" if k in (UNKNOWN, CONTROL) else p.replace(MARK, b" ") for p, k in zip(self.pieces, kind, strict=True)]
        self.out = np.frombuffer(b"".join(text), np.uint8)
        self.out_len = np.array([len(t) for t in text], np.int64)
        self.out_at = np.cumsum(self.out_len) - self.out_len

    def _build(self, normal):
        keys = sorted((self.pieces[i], i) for i in normal)
        size = 1 << 20
        base, check, value = np.zeros(size, np.int32), np.full(size, -1, np.int32), np.full(size, -1, np.int32)
        check[0] = 0
        work, low, dense = [(0, 0, len(keys), 0)], 257, 257
        tries = np.arange(512)
        while work:
            node, a, b, depth = work.pop()
            if len(keys[a][0]) == depth:
                value[node] = keys[a][1]
                a += 1
            if a == b:
                base[node] = 0
                continue
            cuts = [(keys[a][0][depth], a)]
            for x in range(a + 1, b):
                if keys[x][0][depth] != cuts[-1][0]:
                    cuts.append((keys[x][0][depth], x))
            codes = np.array([c for c, _ in cuts]) + 1
            while check[low] != -1:
                low += 1
            at = max((low if len(codes) == 1 else dense) - int(codes[0]), 1)
            begun = at
            while (taken := (check[at + tries[:, None] + codes] != -1).any(1)).all():
                at += len(tries)
            at += int(np.argmin(taken))
            if len(codes) > 1 and at - begun > 2 * len(tries):  # the space before is nearly full for nodes of several children
                dense = at
            base[node] = at
            check[at + codes] = node
            ends = [x for _, x in cuts[1:]] + [b]
            work += [(at + c + 1, x, y, depth + 1) for (c, x), y in zip(cuts, ends, strict=True)]
        top = int(np.flatnonzero(check != -1).max()) + 258
        self.base, self.check, self.value = base[:top].copy(), check[:top].copy(), value[:top].copy()

    def solve(self, words: list[bytes]) -> list[np.ndarray]:
        """Best piece ids of each word (bytes with markers)."""
        out: list = [None] * len(words)
        length = np.array([len(w) for w in words], np.int64)
        for i in np.flatnonzero(length > LONG_WORD):
            out[i] = self._one(words[i])
        for lo, hi in ((0, 8), (8, 12), (12, 20), (20, LONG_WORD)):
            pick = np.flatnonzero((length > lo) & (length <= hi))
            for a in range(0, len(pick), SOLVED_AT_ONCE):
                part = pick[a : a + SOLVED_AT_ONCE]
                for i, ids in zip(part, self._many([words[i] for i in part], length[part]), strict=True):
                    out[i] = ids
        return out

    def _many(self, words, length):
        n, width = len(words), int(length.max())
        text = np.frombuffer(b"".join(w.ljust(width, b"\0") for w in words), np.uint8).reshape(n, width).T.copy().astype(np.int32)
        best = np.full((width + 1, n), -np.inf)
        best[0] = 0
        came = np.zeros((width + 1, n), np.int32)
        piece = np.full((width + 1, n), -1, np.int32)
        char = np.where(text >= 240, 4, np.where(text >= 224, 3, np.where(text >= 192, 2, 1)))
        for s in range(width):
            alive = np.flatnonzero((best[s] > -np.inf) & (length > s))
            if not len(alive):
                continue
            start, own = alive, best[s][alive]
            state = np.zeros(len(alive), np.int32)
            single = np.zeros(n, bool)
            for e in range(s, width):
                nxt = self.base[state] + text[e][alive] + 1
                ok = (self.check[nxt] == state) & (length[alive] > e) & (self.base[state] > 0)
                alive, state, own = alive[ok], nxt[ok], own[ok]
                if not len(alive):
                    break
                value = self.value[state]
                hit = value >= 0
                if hit.any():
                    w, v = alive[hit], value[hit]
                    total = own[hit] + self.score[v]
                    better = total > best[e + 1][w]
                    w, v = w[better], v[better]
                    best[e + 1][w], came[e + 1][w], piece[e + 1][w] = total[better], s, v
                    single[alive[hit]] |= char[s][alive[hit]] == e + 1 - s
            lone = start[~single[start]]
            if len(lone):
                upto = s + np.minimum(char[s][lone], length[lone] - s)
                total = best[s][lone] + self.unknown
                better = total > best[upto, lone]
                lone, upto, total = lone[better], upto[better], total[better]
                best[upto, lone], came[upto, lone], piece[upto, lone] = total, s, -1
        at, rows = length.copy(), np.arange(n)
        steps_id, steps_row = [], []
        while len(rows):
            p, c = piece[at, rows], came[at, rows]
            known = p >= 0
            steps_id.append(p[known])
            steps_row.append(rows[known])
            wide = at - c
            for k in range(1, 5):  # bytes of an unknown character, last first
                un = ~known & (wide >= k)
                if un.any():
                    steps_id.append(self.byte_id[text[at[un] - k, rows[un]]])
                    steps_row.append(rows[un])
            at, rows = c[c > 0], rows[c > 0]
        ids, row = np.concatenate(steps_id)[::-1], np.concatenate(steps_row)[::-1]
        order = np.argsort(row, kind="stable")
        return np.split(ids[order], np.cumsum(np.bincount(row, minlength=n))[:-1])

    def _one(self, word: bytes) -> np.ndarray:
        n = len(word)
        best, came, piece = [-np.inf] * (n + 1), [0] * (n + 1), [-1] * (n + 1)
        best[0] = 0.0
        base, check, value, score = self.base, self.check, self.value, self.score
        for s in range(n):
            if best[s] == -np.inf:
                continue
            lead = word[s]
            char = min(4 if lead >= 240 else 3 if lead >= 224 else 2 if lead >= 192 else 1, n - s)
            state, single = 0, False
            for e in range(s, n):
                b = base[state]
                nxt = b + word[e] + 1
                if b <= 0 or check[nxt] != state:
                    break
                state = nxt
                v = value[state]
                if v >= 0:
                    total = best[s] + score[v]
                    if total > best[e + 1]:
                        best[e + 1], came[e + 1], piece[e + 1] = total, s, v
                    single |= e + 1 - s == char
            if not single and best[s] + self.unknown > best[s + char]:
                best[s + char], came[s + char], piece[s + char] = best[s] + self.unknown, s, -1
        out, at = [], n
        while at:
            out += [piece[at]] if piece[at] >= 0 else [self.byte_id[c] for c in reversed(word[came[at] : at])]
            at = came[at]
        return np.array(out[::-1], np.int32)

    def decode(self, ids: np.ndarray) -> bytes:
        """Bytes of a sequence of ids, markers as spaces, without the one in front."""
        text = self.expand(ids)
        return text[1:] if text[:1] == b" " else text

    def expand(self, ids: np.ndarray) -> bytes:
        size = self.out_len[ids]
        total = int(size.sum())
        if not total:
            return b""
        begin = np.cumsum(size) - size
        return self.out[np.repeat(self.out_at[ids] - begin, size) + np.arange(total)].tobytes()


def _lead(piece: bytes) -> int:
    n = 0
    while piece[n : n + 3] == MARK:
        n += 3
    return n


class Encoder:
    """Encodes many texts; keeps the solutions of words it has met, up to CACHE_WORDS."""

    def __init__(self, trie: PieceTrie):
        self.trie, self.known = trie, {}

    def __call__(self, texts: list[bytes]) -> list[np.ndarray]:
        split = [WORD.findall(b" " + t) if t else [] for t in texts]
        if len(self.known) > CACHE_WORDS:
            self.known.clear()
        new = list({w for s in split for w in s}.difference(self.known))
        self.known.update(zip(new, self.trie.solve([w.replace(b" ", MARK) for w in new]), strict=True))
        known = self.known
        return [np.concatenate([known[w] for w in s]) if s else np.zeros(0, np.int32) for s in split]


def encode(docs: DataFrame, vocabulary: str | None = None, id_col: str = "doc_id") -> DataFrame:
    """(id, token_ids, n_tokens, n_byte_tokens, decoded_sha256, round_trip) per row; every text is decoded again."""
    with open(vocabulary or default_vocabulary(), "rb") as f:  # read by the driver and sent: some hundred kB
        trie = docs.sparkSession.sparkContext.broadcast(PieceTrie(f.read()))
    source = docs.select(id_col, "text")
    schema = source.drop("text").withColumn("token_ids", F.lit(None).cast("array<int>")).withColumn("n_tokens", F.lit(0).cast("long")).withColumn("n_byte_tokens", F.lit(0).cast("long")).withColumn("decoded_sha256", F.lit("")).withColumn("round_trip", F.lit(True)).schema

    def run(it):
        t = trie.value
        is_byte = np.zeros(len(t.pieces), bool)
        is_byte[t.byte_id[t.byte_id >= 0]] = True
        coder = Encoder(t)
        for batch in it:
            for a, b in slices(batch.column(1), SLICE_BYTES):
                texts = as_bytes(batch.column(1).slice(a, b - a))
                ids = coder(texts)
                n = np.array([len(x) for x in ids], np.int64)
                flat = np.concatenate(ids) if ids else np.zeros(0, np.int32)
                ends = np.cumsum(n)
                fallback = np.concatenate([[0], np.cumsum(is_byte[flat])])
                size = np.concatenate([[0], np.cumsum(t.out_len[flat])])
                whole = t.expand(flat)
                decoded = [whole[size[e - k] + (k > 0) : size[e]] for e, k in zip(ends, n, strict=True)]
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]).astype(np.int32)), pa.array(flat.astype(np.int32)))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), lists, pa.array(n), pa.array(fallback[ends] - fallback[ends - n]), pa.array([hashlib.sha256(d).hexdigest() for d in decoded]), pa.array([d == x for d, x in zip(decoded, texts, strict=True)])],
                    schema.fieldNames(),
                )

    return source.mapInArrow(freed(run), schema)


def decode(encoded: DataFrame, vocabulary: str | None = None, id_col: str = "doc_id") -> DataFrame:
    """(id, text) from (id, token_ids); null ids give null."""
    with open(vocabulary or default_vocabulary(), "rb") as f:
        trie = encoded.sparkSession.sparkContext.broadcast(PieceTrie(f.read()))
    source = encoded.select(id_col, "token_ids")

    def run(it):
        for pdf in it:
            text = [None if x is None else trie.value.decode(np.asarray(x, np.int64)).decode("utf-8", "replace") for x in pdf.pop("token_ids")]
            yield pdf.assign(text=text)

    return source.mapInPandas(run, source.drop("token_ids").withColumn("text", F.lit("")).schema)


def op6_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"))


SQL: dict[str, str] = {}
