"""Language identification: averaged hashed subword embeddings with a linear softmax, trained by SGD in numpy.

Features are character 1- to 4-grams (lower-cased letters, all else folded to a space, runs of spaces to one), hashed
into a fixed number of rows of an embedding matrix; a text is the mean of its rows and a linear softmax reads the
language from it. As both maps are linear, a fitted model is one small table of votes, so scoring a text is one gather
and one mean over the whole of it, block by block. A temperature is fitted on rows that took no part in training; on
them too the least calibrated confidence that is kept is chosen: one half (below it the answer is more likely wrong
than right), lowered so that at most MAX_LOSS of their right answers are rejected.

The classifier is fitted on a bounded sample of labelled rows (SAMPLE_ROWS; the rows with the smallest hash of doc_id,
lang and length), the only use of a sample here; every row and whole text is scored.

Defined cases: null text, or one without a letter (Unicode category L, any plane), is `und` with score 0 and is
rejected; no labelled row: everything is `und`; ties go to the alphabetically first language; a null doc_id is not held
out; repeated rows count each; empty tables give no rows; other columns are never read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import freed, slices, table

ROWS, DIM, ORDERS = 1 << 14, 16, 4
SAMPLE_ROWS, EPOCHS, RATE, BATCH = 4000, 12, 4.0, 16
#: A text goes if its calibrated chance is below the fitted bound: one half, or less where that would reject more than
#: this share of the rightly identified rows kept from training.
REJECT, MAX_LOSS = 0.5, 0.002
#: Code points worked on at once (some 60 bytes each).
PIECE = 1 << 18


def _lower(c: int) -> int:
    """Folded code point: a letter in lower case, a space for all else."""
    ch = chr(c)
    low = ch.lower()
    return (ord(low) if len(low) == 1 else c) if ch.isalpha() else 32


class Features:
    """Hashed character n-grams of texts, block by block; a long text is cut into blocks that overlap by an n-gram."""

    def __init__(self):
        self.fold = np.array([_lower(c) for c in range(1 << 16)], np.uint32)

    def _folded(self, text: str) -> np.ndarray:
        code = np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)
        low = self.fold[np.minimum(code, (1 << 16) - 1)]
        high = code >= 1 << 16
        if high.any():
            odd, at = np.unique(code[high], return_inverse=True)
            low[high] = np.array([_lower(c) for c in odd.tolist()], np.uint32)[at]
        return low

    def blocks(self, texts: list[str | None]):
        """Lists of (number, from, upto) that together hold at most about PIECE code points."""
        now, size = [], 0
        for i, t in enumerate(texts):
            n = len(t or "")
            for a in range(0, max(n, 1), PIECE):
                b = min(a + PIECE, n)
                if now and size + b - a > PIECE:
                    yield now
                    now, size = [], 0
                now.append((i, a, b))
                size += b - a + 1
        if now:
            yield now

    def __call__(self, texts: list[str | None]):
        """Per block: numbers of its texts, hashed features, the text of each (by its place in numbers), has it letters."""
        tail = np.zeros(0, np.uint32)
        for part in self.blocks(texts):
            # a space stands before and after each text; a block that goes on with a text starts with its last codes
            cut = ["" if texts[i] is None else texts[i][a:b] for i, a, b in part]
            going_on = part[0][1] > 0
            spaced = [("" if a else " ") + x + ("" if b < len(texts[i] or "") else " ") for x, (i, a, b) in zip(cut, part, strict=True)]
            low = self._folded("".join(spaced))
            length = np.array([len(x) for x in spaced])
            before = len(tail) if going_on else 0
            if going_on:
                low, length[0] = np.concatenate([tail, low]), length[0] + before
            owner = np.repeat(np.arange(len(part)), length)
            space = low == 32
            keep = ~space
            keep[1:] |= ~space[:-1] | (owner[1:] != owner[:-1])
            keep[:1] = True
            keep[:before] = True
            low, owner, space = low[keep], owner[keep], space[keep]
            tail = low[owner == len(part) - 1][1 - ORDERS :]
            letters = np.bincount(owner[~space], minlength=len(part)) > 0
            low = low.astype(np.uint64)
            h = np.zeros(len(low), np.uint64)
            rows, who = [], []
            for k in range(ORDERS):
                h = h[: len(low) - k] * np.uint64(0x100000001B3) + low[k:] + np.uint64(k + 1)
                same = owner[: len(h)] == owner[k:]
                same[: max(0, before - k)] = False  # counted in the block before
                x = h[same]
                x = (x ^ (x >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15)
                rows.append((x >> np.uint64(50)).astype(np.int32))
                who.append(owner[: len(h)][same].astype(np.int32))
            yield np.array([i for i, _, _ in part]), np.concatenate(rows), np.concatenate(who), letters

    def bag(self, text: str) -> tuple[np.ndarray, np.ndarray, bool]:
        """Distinct features of one text, their counts, has it letters."""
        count, any_letter = np.zeros(ROWS, np.int64), False
        for _, rows, _, letters in self([text]):
            count += np.bincount(rows, minlength=ROWS)
            any_letter |= bool(letters.any())
        found = np.flatnonzero(count)
        return found.astype(np.int32), count[found].astype(np.int32), any_letter


class SubwordModel:
    """Votes of each hashed feature for each language, a temperature, the languages and the least confidence kept."""

    def __init__(self, languages, votes, bias, temperature=1.0, reject=REJECT):
        self.languages, self.votes, self.bias, self.temperature, self.reject = languages, votes, bias, temperature, reject

    def probabilities(self, z: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Chances from the sums of votes over size features."""
        z = (z / np.maximum(size, 1)[:, None] + self.bias) * self.temperature
        z = np.exp(z - z.max(1, keepdims=True))
        return z / z.sum(1, keepdims=True)

    def judge(self, texts: list[str | None], make: Features) -> tuple[list[str], np.ndarray]:
        """Language (`und`: none) and calibrated chance of each text."""
        n = len(texts)
        z, size, letters = np.zeros((n, len(self.languages))), np.zeros(n), np.zeros(n, bool)
        for number, rows, who, some in make(texts):
            size[number] += np.bincount(who, minlength=len(number))
            letters[number] |= some
            for j in range(len(self.languages)):
                z[number, j] += np.bincount(who, weights=self.votes[j][rows], minlength=len(number))
        p = self.probabilities(z, size)
        best = p.argmax(1)
        return [self.languages[b] if s else "und" for b, s in zip(best, letters, strict=True)], np.where(letters, p[np.arange(n), best], 0.0)


def train(bags: list[tuple[np.ndarray, np.ndarray]], labels: list[str], seed: int = 7) -> SubwordModel:
    """Fit on (rows, counts) of each text; every fourth text is kept for the temperature and the rejection."""
    languages = sorted(set(labels))
    y = np.array([languages.index(x) for x in labels])
    rng = np.random.default_rng(seed)
    table_ = rng.normal(0, 0.1, (ROWS, DIM))
    weights, bias = rng.normal(0, 0.1, (DIM, len(languages))), np.zeros(len(languages))
    held = np.arange(len(y)) % 4 == 3
    fit = np.flatnonzero(~held) if (~held).sum() else np.arange(len(y))
    mean = lambda i: (bags[i][1] / bags[i][1].sum()) @ table_[bags[i][0]]
    for epoch in range(EPOCHS):
        rate = RATE * (1 - epoch / EPOCHS)
        for part in np.array_split(rng.permutation(fit), max(1, len(fit) // BATCH)):
            hidden = np.stack([mean(i) for i in part])
            z = hidden @ weights + bias
            p = np.exp(z - z.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            p[np.arange(len(part)), y[part]] -= 1
            p /= len(part)
            back = p @ weights.T
            weights -= rate * hidden.T @ p
            bias -= rate * 0.1 * p.sum(0)
            for i, g in zip(part, back, strict=True):
                table_[bags[i][0]] -= rate * np.outer(bags[i][1] / bags[i][1].sum(), g)
    votes = (table_ @ weights).T.copy()
    model = SubwordModel(languages, votes, bias)
    check = np.flatnonzero(held) if held.any() else np.arange(len(y))
    z = np.stack([(bags[i][1] / bags[i][1].sum()) @ votes.T[bags[i][0]] + bias for i in check])

    def loss(t):
        s = z * t
        s = s - s.max(1, keepdims=True)
        return float((np.log(np.exp(s).sum(1)) - s[np.arange(len(check)), y[check]]).mean())

    model.temperature = min((0.25, 0.5, 0.75, 1.0, 1.25, 1.5, 2.0, 3.0, 4.0), key=loss)
    p = model.probabilities(z - bias, np.ones(len(z)))
    right = np.sort(p.max(1)[p.argmax(1) == y[check]])
    if len(right):
        model.reject = min(REJECT, float(right[int(MAX_LOSS * len(right))]))
    return model


MODEL = pa.schema([("languages", pa.list_(pa.string())), ("votes", pa.binary()), ("bias", pa.binary()), ("temperature", pa.float64()), ("reject", pa.float64())])


def held_out(modulus: int = 3, remainder: int = 1) -> Column:
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(modulus)) == remainder, F.lit(False))


def fit(docs: DataFrame) -> SubwordModel | None:
    """Train on at most SAMPLE_ROWS labelled rows of docs(doc_id, text, lang)."""
    named = docs.select("text", "lang", F.xxhash64("doc_id", "lang", F.octet_length("text")).alias("h")).where("lang is not null and text is not null")
    # only hashes compete for a place, texts of the chosen rows are read after that
    last = named.select("h").orderBy("h").limit(SAMPLE_ROWS).agg(F.max("h")).first()[0]
    if last is None:
        return None

    def bags(it):
        make = Features()
        kind = pa.schema([("lang", pa.string()), ("rows", pa.binary()), ("counts", pa.binary())])
        for batch in it:
            for a, b in slices(batch.column(0)):
                out = {"lang": [], "rows": [], "counts": []}
                for t, lang in zip(batch.column(0).slice(a, b - a).to_pylist(), batch.column(1).slice(a, b - a).to_pylist(), strict=True):
                    r, c, letters = make.bag(t)
                    if letters:
                        out["lang"].append(lang)
                        out["rows"].append(r.tobytes())
                        out["counts"].append(c.tobytes())
                yield pa.RecordBatch.from_pydict(out, schema=kind)

    def teach(it):
        got = sorted(x for batch in it for x in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True))
        if got:
            m = train([(np.frombuffer(r, np.int32), np.frombuffer(c, np.int32)) for _, r, c in got], [lang for lang, _, _ in got])
            yield pa.RecordBatch.from_pydict({"languages": [m.languages], "votes": [m.votes.tobytes()], "bias": [m.bias.tobytes()], "temperature": [float(m.temperature)], "reject": [float(m.reject)]}, schema=MODEL)

    # SAMPLE_ROWS bags of at most ROWS features meet in one task, where the model is fitted; it alone comes to the driver.
    # Rows of equal id, lang and length give one
    chosen = named.where(F.col("h") <= F.lit(last)).groupBy("h").agg(F.min(F.struct("text", "lang")).alias("x")).select("x.text", "x.lang")
    there = chosen.mapInArrow(freed(bags), "lang string, rows binary, counts binary").repartition(1)
    got = there.mapInArrow(freed(teach), "languages array<string>, votes binary, bias binary, temperature double, reject double").toArrow().to_pylist()
    if not got:
        return None
    m = got[0]
    return SubwordModel(m["languages"], np.frombuffer(m["votes"]).reshape(len(m["languages"]), ROWS), np.frombuffer(m["bias"]), m["temperature"], m["reject"])


def predict(docs: DataFrame, model: SubwordModel | None, id_col: str = "doc_id") -> DataFrame:
    """(id, lang_pred, score, rejected) per row; only the text decides."""
    source = docs.select(id_col, "text")
    schema = source.drop("text").withColumn("lang_pred", F.lit("")).withColumn("score", F.lit(0.0)).withColumn("rejected", F.lit(True)).schema

    def run(it):
        make = Features()
        for batch in it:
            for a, b in slices(batch.column(1)):
                texts = batch.column(1).slice(a, b - a).to_pylist()
                names, score = model.judge(texts, make) if model else (["und"] * len(texts), np.zeros(len(texts)))
                rejected = [n == "und" or s < model.reject for n, s in zip(names, score.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(names, pa.string()), pa.array(score, pa.float64()), pa.array(rejected, pa.bool_())], [id_col, "lang_pred", "score", "rejected"])

    return source.mapInArrow(freed(run), schema)


def keep_identified(docs: DataFrame) -> DataFrame:
    """docs without the rows whose text has no identifiable language. The model is fitted on docs itself."""
    model = fit(docs)
    at = docs.columns.index("text")

    def run(it):
        make = Features()
        for batch in it:
            for a, b in slices(batch.column(at)):
                part = batch.slice(a, b - a)
                names, score = model.judge(part.column(at).to_pylist(), make)
                yield part.filter(pa.array([n != "und" and s >= model.reject for n, s in zip(names, score.tolist(), strict=True)], pa.bool_()))

    return docs.mapInArrow(freed(run), docs.schema) if model else docs.limit(0)


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit(docs.where(~held_out()))
    return predict(docs, model).withColumn("held_out", held_out())


SQL: dict[str, str] = {}
