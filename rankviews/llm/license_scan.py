"""Licence scan by a positional index of rare words, in DataFrame functions only.

Phrases are word lists. Each phrase is indexed under its words with their offsets; a file's licence words are weighed
by inverse document frequency over all documents. For every file the highest-IDF licence word of each phrase it could
hold is looked up, its postings (phrase, offset) give the start the phrase would have, the postings of the phrase's
other words are intersected at the same relative position, and a start that all words agree on is a place. Templates
ask for several places: their key phrases are mandatory. Everything happens within a row, so nothing is shuffled but
the document frequencies of the (fixed) licence vocabulary.

Defined cases: null text counts as empty (0 words, no label, score 0); words of any length; repeated rows count each;
empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, UPPER, stored, table

WORDS = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Fixed values of the contract: phrase and label.
BASE = (("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit"))
#: Templates beside the base phrases: name and key phrases (fixed values, from the public licence texts). A label needs
#: all its keys.
KEYS = {
    "lgpl": ("gnu lesser general public license",),
    "agpl": ("gnu affero general public license",),
    "gpl-notice": ("is free software you can redistribute it and or modify it under the terms of the gnu", "without even the implied warranty of merchantability or fitness for a particular purpose"),
    "apache-notice": ("licensed under the apache license", "you may not use this file except in compliance with the license", "without warranties or conditions of any kind either express or implied"),
    "mpl": ("mozilla public license",),
    "mpl-notice": ("subject to the terms of the mozilla public license", "if a copy of the mpl was not distributed with this file"),
    "bsd": ("redistribution and use in source and binary forms", "neither the name"),
    "bsd-two": ("redistributions of source code must retain the above copyright notice", "redistributions in binary form must reproduce the above copyright notice"),
    "bsd-named": ("bsd license",),
    "mit-text": ("permission is hereby granted free of charge", "the software is provided as is"),
    "mit-notice": ("the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software", "to deal in the software without restriction"),
    "isc": ("permission to use copy modify and or distribute this software", "provided that the above copyright notice and this permission notice appear in all copies"),
    "zlib": ("altered source versions must be plainly marked as such", "this notice may not be removed or altered from any source distribution"),
    "cc": ("creative commons",),
    "unlicense": ("released into the public domain",),
    "epl": ("eclipse public license",),
    "boost": ("boost software license",),
    "spdx": ("spdx license identifier",),
    "all-rights-reserved": ("all rights reserved",),
}
LABEL_OF = {"gpl-notice": "gpl", "apache-notice": "apache", "mpl-notice": "mpl", "bsd-two": "bsd", "bsd-named": "bsd", "mit-text": "mit", "mit-notice": "mit"}


def phrases() -> list[str]:
    return list(dict.fromkeys([p for p, _ in BASE] + [p for keys in KEYS.values() for p in keys]))


def _templates() -> list[tuple[str, ...]]:
    return [(p,) for p, _ in BASE] + list(KEYS.values())


def vocabulary() -> list[str]:
    return sorted({w for p in phrases() for w in p.split()})


def word_array(text: Column) -> Column:
    """Words of a text, A-Z lower-cased. What is no word is ASCII, so all of it becomes a space and is split there."""
    between = "".join(chr(c) for c in range(128) if not chr(c).isalnum())
    folded = F.translate(F.coalesce(text, F.lit("")), UPPER + between, LOWER + " " * len(between))
    return F.array_remove(F.split(folded, " "), "")


def _prepared(docs: DataFrame) -> DataFrame:
    """docs with n_words and hits: array of (pos, w) of the licence words of each text."""

    def look(words: Column) -> Column:
        at = F.array_compact(F.transform(words, lambda w, i: F.when(w.isin(vocabulary()), i)))
        return F.struct(F.size(words).cast("long").alias("n_words"), F.transform(at, lambda i: F.struct(i.cast("long").alias("pos"), F.get(words, i).alias("w"))).alias("hits"))

    # the array of one array binds the words: they are made once for both columns
    return docs.withColumn("__found", F.transform(F.array(word_array(F.col("text"))), look)[0]).select(*docs.columns, "__found.n_words", "__found.hits")


def document_frequency(docs: DataFrame) -> dict[str, int]:
    """Number of documents with each licence word (a fixed vocabulary, so a bounded result)."""
    words = F.array_distinct(F.transform("hits", lambda x: x["w"]))
    rows = docs.select(F.explode(words).alias("w")).groupBy("w").count().collect()
    return {r["w"]: r["count"] for r in rows}


def _places(phrase: str, frequency: dict[str, int]) -> Column:
    """Starts of a phrase, from hits: the rarest word first, the others intersected at their relative position."""
    words = phrase.split()
    rare = min(range(len(words)), key=lambda i: (frequency.get(words[i], 0), i))

    def starts(i: int) -> Column:
        return F.transform(F.filter("hits", lambda x: x["w"] == words[i]), lambda x: x["pos"] - i)

    every = reduce(F.array_intersect, [starts(i) for i in range(len(words)) if i != rare], starts(rare))
    return F.when(F.array_contains("held", words[rare]), F.array_sort(every)).otherwise(F.array().cast("array<bigint>"))


def scan_licenses(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    score is the largest share of a template's words that its phrases found in the text make up (1: all its keys).
    """
    names = phrases()
    # the licence words of each text are few; they are kept for the second look, the texts are read once
    df = stored(_prepared(docs.select("doc_id", F.col("text").alias("text"))).drop("text"))
    frequency = document_frequency(df)
    # a phrase is only searched where its rarest word occurs; most files have none of these
    df = df.withColumn("held", F.array_distinct(F.transform("hits", lambda x: x["w"])))
    df = df.select("doc_id", "n_words", *[_places(p, frequency).alias(f"__p{i}") for i, p in enumerate(names)])
    col = {p: F.col(f"__p{i}") for i, p in enumerate(names)}
    base = F.concat(*[col[p] for p, _ in BASE])
    base_labels = F.array_compact(F.array(*[F.when(F.size(col[p]) > 0, F.lit(label)) for p, label in BASE]))
    found = [F.when(reduce(lambda a, b: a & b, [F.size(col[p]) > 0 for p in keys]), F.lit(LABEL_OF.get(name, name))) for name, keys in KEYS.items()]
    joined = lambda a: F.concat_ws(",", F.array_sort(F.array_distinct(a)))
    part = lambda keys: reduce(lambda a, b: a + b, [F.when(F.size(col[p]) > 0, F.lit(len(p.split()))).otherwise(F.lit(0)) for p in keys]) / sum(len(p.split()) for p in keys)
    return df.select(
        "doc_id",
        "n_words",
        F.size(base).cast("long").alias("n_base"),
        F.array_min(base).alias("first_word"),
        F.array_max(base).alias("last_word"),
        joined(base_labels).alias("base_labels"),
        joined(F.concat(base_labels, F.array_compact(F.array(*found)))).alias("labels"),
        F.greatest(*[part(keys) for keys in _templates()]).cast("double").alias("score"),
    )


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents"))


def _sql() -> str:
    fold = f"regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{WORDS}')"
    names = phrases()
    cols = []
    for i, p in enumerate(names):
        w = p.split()
        test = " AND ".join(f"w[i + {j}] = '{x}'" for j, x in enumerate(w))
        cols.append(f"list_transform(list_filter(range(1, len(w) - {len(w) - 2}), lambda i: {test}), lambda i: i - 1) AS p{i}")
    of = {p: f"p{i}" for i, p in enumerate(names)}
    base = " || ".join(of[p] for p, _ in BASE)
    base_labels = "[" + ", ".join(f"CASE WHEN len({of[p]}) > 0 THEN '{label}' END" for p, label in BASE) + "]"
    found = "[" + ", ".join("CASE WHEN " + " AND ".join(f"len({of[p]}) > 0" for p in keys) + f" THEN '{LABEL_OF.get(n, n)}' END" for n, keys in KEYS.items()) + "]"
    joined = lambda a: f"coalesce(array_to_string(list_sort(list_distinct(list_filter({a}, lambda x: x IS NOT NULL))), ','), '')"
    part = lambda keys: "(" + " + ".join(f"CASE WHEN len({of[p]}) > 0 THEN {len(p.split())} ELSE 0 END" for p in keys) + f") / CAST({sum(len(p.split()) for p in keys)} AS DOUBLE)"
    score = "greatest(" + ", ".join(part(keys) for keys in _templates()) + ")"
    return f"""
WITH w AS (SELECT doc_id, {fold} AS w FROM documents),
p AS (SELECT doc_id, len(w) AS n_words, {', '.join(cols)} FROM w)
SELECT doc_id, n_words, len({base}) AS n_base, list_min({base}) AS first_word, list_max({base}) AS last_word,
       {joined(base_labels)} AS base_labels, {joined(f'{base_labels} || {found}')} AS labels,
       {score} AS score
FROM p"""


SQL = {"op1_license_scan": _sql()}
