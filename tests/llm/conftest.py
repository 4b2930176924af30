"""Shared by the tests of the corpus operators."""

import random

import pytest


@pytest.fixture(scope="session")
def docs_of(spark):
    def make(rows, extra=False):
        """rows: (doc_id, text[, lang]); extra columns have names that operators use inside."""
        rows = [(r[0], r[1], r[2] if len(r) > 2 else "en") for r in rows]
        df = spark.createDataFrame(rows, "doc_id long, text string, lang string").selectExpr("*", "'s' as source", "cast(length(text) as long) as n_chars")
        if extra:
            df = df.selectExpr("*", "1 as tok", "2 as chunk", "'x' as sha", "3 as doc", "4 as g", "5 as hits", "'q' as keep_id")
        return df

    return make


@pytest.fixture(scope="session")
def prose():
    rng = random.Random(3)
    vocab = ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 7))) for _ in range(400)]

    def make(n, seed):
        r = random.Random(seed)
        return " ".join(r.choice(vocab) for _ in range(n))

    return make
