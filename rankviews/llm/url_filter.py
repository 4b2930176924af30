"""URL filter: rules by host and path, host word segmentation, naive Bayes on the segmented tokens.

The longest rule that fits decides. Other URLs go to the method: each run of letters in the labels of the host and in
the path is cut into words by a unigram Viterbi (known words by their log frequency, unknown strings by a cost that
grows with their length), and multinomial naive Bayes compares the two classes.

The words and their frequencies are counted over all rows: the distinct runs are cut once with the seed words, what
those leave uncut becomes a word, and the counts of all pieces give the costs of the second cut. Each distinct run is
joined with the words inside it, so no word list is gathered. Naive Bayes learns from the seed words, each as
SEED_WEIGHT hosts, and from the hosts that the rules label: those of TRAIN_URLS URLs at most, the first by a hash; one in
ten (by another hash) is never learned from. A host counts once, however many of its pages there are, and ALPHA hosts
more are supposed for each word of each class, so that a word decides only if many hosts agree. Only the words of hosts
are learned, as the path is what the rules decide by; path words are scored by what is known of them.

Defined cases: null url, or one without ://, has empty host and path, no rule and is allowed; ties go to allow; an
empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import chunk_store, chunk_texts, stored, table

#: Fixed values of the contract: (action, host, path prefix).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))

#: Seed words of the two classes, by common categories of block lists; not taken from any table.
BLOCKED = """adult porn xxx sex nude escort webcam erotic hentai fetish casino poker roulette slots jackpot gambling betting bets
pills viagra cialis steroids replica counterfeit spam phishing malware spyware clickbait
ads adserver adclick tracker popunder popup warez torrent keygen payday giveaway"""
ALLOWED = """news blog article post index home about contact docs guide manual wiki library school university college
science research journal paper data open source code project team forum help support community travel food recipe garden
book books music art history city local weather sport health clinic doctor market shop store product catalog page site
archive category tag topic author search login account profile user map education hotel
shipping learn teacher public national family house home office business company service bank water green river"""
#: Words to cut by that speak for neither class.
NEUTRAL = """free cheap online best top new my get click buy sale win day time world live play game video photo web net mail
mobile www html htm php img static"""
TRAIN_URLS = 20_000
SEED_WEIGHT, ALPHA, PRIOR_BLOCK = 20, 5.0, 0.2
#: No piece of a cut is longer.
LONGEST = 12
CHUNK_BYTES = 2 << 20


class HostJudge:
    """Segmentation model and naive Bayes classifier trained on labelled strings."""

    def __init__(self, blocked: str = BLOCKED, allowed: str = ALLOWED, prior_block: float = PRIOR_BLOCK, alpha: float = ALPHA, learned: tuple[Counter, Counter] | None = None):
        bad, good = (Counter(f"{x} {NEUTRAL}".split()) for x in (blocked, allowed))
        self.seed = words = bad + good
        total = sum(words.values())
        self.cost = {w: -math.log(c / (2 * total)) for w, c in words.items()}
        self.longest = max(map(len, words))
        self.unknown = -math.log(1 / (2 * total))
        bad, good = (Counter({w: n * SEED_WEIGHT for w, n in c.items()}) for c in (bad, good))
        words = bad + good
        if learned:
            bad, good = bad + learned[0], good + learned[1]
            words = bad + good
        size = len(words) + 1
        n_bad, n_good = sum(bad.values()), sum(good.values())
        self.odds = {w: math.log((bad[w] + alpha) / (n_bad + alpha * size)) - math.log((good[w] + alpha) / (n_good + alpha * size)) for w in words}
        self.prior = math.log(prior_block / (1 - prior_block))

    def segment(self, text: str, cost: dict | None = None, unknown: float | None = None) -> list[str]:
        """Cheapest cut of a lower-case string into words; neighbouring unknown letters stay together."""
        known, unknown = (self.cost, self.unknown) if cost is None else (cost, unknown)
        n = len(text)
        best, came = [0.0] + [math.inf] * n, [0] * (n + 1)
        for e in range(1, n + 1):
            for s in range(max(0, e - max(self.longest, LONGEST)), e):
                w = text[s:e]
                cost = best[s] + known.get(w, unknown + 2.5 * (e - s))
                if cost < best[e]:
                    best[e], came[e] = cost, s
        out, at = [], n
        while at:
            out.append(text[came[at] : at])
            at = came[at]
        return out[::-1]

    def log_odds(self, tokens: list[str]) -> float:
        return self.prior + sum(self.odds.get(w, 0.0) for w in tokens)


def split_url(url: str | None) -> tuple[str, str]:
    """(host, path) by the contract; A-Z of the host lower-cased."""
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    host = re.split(r"[/?#]", rest, maxsplit=1)[0]
    path = re.split(r"[?#]", rest[len(host) :], maxsplit=1)[0]
    return host.translate({c: c + 32 for c in range(65, 91)}), path


def matching_rule(host: str, path: str, rules=RULES):
    """The longest (host and path together) rule that fits the host, its subdomains and the path; or None."""
    fits = [(len(h) + len(p), h, p, a) for a, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fits) if fits else None


def runs_of(host: str, path: str) -> list[str]:
    """Lower-case runs of letters; the top level of the host says nothing of the site."""
    labels = host.split(".")
    labels = labels[:-1] if len(labels) > 1 else labels
    return re.findall(r"[^\W\d_]+", (" ".join(labels) + " " + path).lower())


def count_runs(store: DataFrame) -> DataFrame:
    """(chunk, run, n): the distinct runs of each chunk."""
    def count(it):
        for pdf in it:
            for row in pdf.itertuples():
                found: Counter = Counter()
                for url in chunk_texts(row):
                    found.update(runs_of(*split_url(url.decode())))
                if found:
                    yield pd.DataFrame({"chunk": row.chunk, "run": list(found), "n": list(found.values())}, columns=["chunk", "run", "n"])

    return stored(store.mapInPandas(count, "chunk long, run string, n long"))


def segmented(asked: DataFrame, seed: HostJudge) -> DataFrame:
    """(run, tokens) of each distinct run, cut by word counts over all rows."""
    runs = stored(asked.groupBy("run").agg(F.sum("n").alias("n")))

    def first_cut(it):
        for pdf in it:
            found: Counter = Counter()
            for run, n in zip(pdf["run"], pdf["n"], strict=True):
                for w in seed.segment(run):
                    found[w] += n
            if found:
                yield pd.DataFrame({"word": list(found), "n": list(found.values())}, columns=["word", "n"])

    words = stored(runs.mapInPandas(first_cut, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")))
    total = int(words.agg(F.sum("n")).first()[0] or 0) + sum(seed.seed.values())

    def inside(it):
        for pdf in it:
            for run in pdf["run"]:
                parts = {run[a:b] for a in range(len(run)) for b in range(a + 1, min(a + max(LONGEST, seed.longest), len(run)) + 1)}
                yield pd.DataFrame({"run": run, "word": list(parts)})

    def second_cut(it):
        for pdf in it:
            tokens = []
            for run, found in zip(pdf["run"], pdf["words"], strict=True):
                cost = {x["word"]: -math.log((x["n"] + seed.seed[x["word"]]) / (2 * total)) for x in found}
                tokens.append(seed.segment(run, cost, math.log(2 * total)))
            yield pd.DataFrame({"run": list(pdf["run"]), "tokens": tokens})

    # every run has words inside it: the pieces of its own first cut
    held = runs.select("run").mapInPandas(inside, "run string, word string").join(words, "word").groupBy("run").agg(F.collect_list(F.struct("word", "n")).alias("words"))
    return stored(held.mapInPandas(second_cut, "run string, tokens array<string>"))


def labelled(source: DataFrame, rules, held_out: bool) -> list[tuple[str, list[str]]]:
    """(action, runs of the host) of each host of at most TRAIN_URLS URLs that rules label, the first by a hash."""
    def fits(it):
        for pdf in it:
            found = [(u, matching_rule(*split_url(u), rules)) for u in pdf["url"]]
            if found := [(u, r[3]) for u, r in found if r]:
                yield pd.DataFrame(found, columns=["url", "action"])

    part = F.pmod(F.xxhash64("url", F.lit(1)), F.lit(10)) == 0
    rows = source.where(part if held_out else ~part).select("url").mapInPandas(fits, "url string, action string")
    found = rows.orderBy(F.xxhash64("url"), "url").limit(TRAIN_URLS).collect()
    return [(action, runs_of(host, "")) for action, host in sorted({(r["action"], split_url(r["url"])[0]) for r in found})]


def fit(source: DataFrame, cut: DataFrame, rules, seed: HostJudge) -> HostJudge:
    """Naive Bayes from the seed words and the hosts that rules label."""
    rows = labelled(source, rules, held_out=False)
    wanted = {r for _, runs in rows for r in runs}
    if not wanted:
        return seed
    asked = source.sparkSession.createDataFrame([(r,) for r in sorted(wanted)], "run string")
    tokens = {r["run"]: r["tokens"] for r in cut.join(asked, "run").collect()}  # the runs of TRAIN_URLS URLs
    count = {"block": Counter(), "allow": Counter()}
    for action, runs in rows:
        count[action].update({w for r in runs for w in tokens[r]})
    return HostJudge(learned=(count["block"], count["allow"]))


OUT = "host string, path string, rule string, verdict string, score double, tokens array<string>"


def filter_urls(pages: DataFrame, rules=RULES, judge: HostJudge | None = None) -> DataFrame:
    """pages(page_id, url) with host, path, rule, verdict, score (chance of block by the method) and tokens."""
    source = pages.select(F.col("page_id").cast("long").alias("page_id"), "url")
    store = chunk_store(source.select(F.col("page_id").alias("id"), F.lit(True).alias("flag"), F.col("url").alias("text")), CHUNK_BYTES)
    asked = count_runs(store)
    cut = segmented(asked, judge or HostJudge())
    judge = judge or fit(source, cut, rules, HostJudge())
    names = ["page_id", "host", "path", "rule", "verdict", "score", "tokens"]

    def decide(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if left.empty:
            return pd.DataFrame(columns=names)
        tokens = dict(zip(right["run"], right["tokens"], strict=True))
        out = []
        for row in left.itertuples():
            for i, url in zip(row.ids, chunk_texts(row), strict=True):
                host, path = split_url(url.decode())
                rule = matching_rule(host, path, rules)
                toks = [w for r in runs_of(host, path) for w in tokens[r]]
                chance = 1 / (1 + math.exp(-max(-500.0, min(500.0, judge.log_odds(toks)))))
                out.append((i, host, path, rule and rule[1] + rule[2], rule[3] if rule else "block" if chance > 0.5 else "allow", chance, toks))
        return pd.DataFrame(out, columns=names).astype({"page_id": "Int64"})

    replies = asked.drop("n").join(cut, "run")
    return store.groupBy("chunk").cogroup(replies.groupBy("chunk")).applyInPandas(decide, "page_id long, " + OUT)


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filter_urls(table(spark, sf_dir, "pages"))


SQL: dict[str, str] = {}
