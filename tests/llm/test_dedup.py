"""Exact dedup, repeat removal and the Jaccard join against brute force."""

import hashlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from helpers import rows_of

from rankviews.llm import exact_dedup as ex
from rankviews.llm import jaccard_join as jj
from rankviews.llm import repeat_removal as rr

from llm_helpers import edge_rows

LOWER = {c: c + 32 for c in range(65, 91)}


def lower(t):
    return (t or "").translate(LOWER)


@pytest.mark.parametrize("n", [0, 1, 2, 3, 50, 3000])
def test_perfect_hash(n):
    rng = np.random.default_rng(n)
    words = rng.integers(0, 2**63, (n, 4)).astype(np.uint64)
    index = ex.PerfectHash(words)
    assert sorted(index.slot_of) == list(range(n))
    assert (index.lookup(words) == np.arange(n)).all()
    assert (index.lookup(rng.integers(0, 2**63, (200, 4)).astype(np.uint64)) == -1).all()


def test_exact_dedup_edge_cases(docs_of, prose):
    rows = edge_rows(prose)
    got = ex.exact_dedup(docs_of(rows, extra=True)).toPandas()
    assert len(got) == len(rows)
    groups = defaultdict(list)
    for d, t in rows:
        groups[hashlib.sha256(lower(t).encode()).hexdigest()].append(d)
    for r in got.itertuples():
        ids = groups[r.text_sha256]
        best = max((i for i in ids if i is not None), default=None)
        assert r.group_size == len(ids) and (r.keep_id == best or best is None)
    assert got.groupby("text_sha256")["kept"].sum().eq(1).all()
    stay = ex.keep_exact(docs_of(rows, extra=True)).toPandas()
    assert len(stay) == len(groups) and "chunk" in stay.columns
    assert ex.exact_dedup(docs_of([])).count() == 0 and ex.keep_exact(docs_of([])).count() == 0


def test_history(docs_of):
    old, new = docs_of([(1, "a"), (9, "b")]), docs_of([(2, "A"), (3, "c"), (4, "C"), (5, "b")])
    got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in ex.exact_dedup(new, old).collect()}
    assert got == {1: (2, 2, False), 2: (2, 2, True), 9: (9, 2, True), 5: (9, 2, False), 3: (4, 2, False), 4: (4, 2, True)}


def test_sql_forms(spark, sf_dir, duck):
    for run, text in ((ex.op7_exact_dedup, ex.SQL["op7_exact_dedup"]), (jj.op10_jaccard_join, jj.SQL["op10_jaccard_join"])):
        assert rows_of(run(spark, sf_dir).toPandas()) == rows_of(duck.execute(text).df())


def test_cover():
    assert rr.is_difference_cover(rr.COVER, rr.PERIOD)


def brute_repeats(texts, length=200):
    count = Counter(t[i : i + length] for t in texts for i in range(len(t) - length + 1))
    out = []
    for t in texts:
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - length + 1):
            if count[t[i : i + length]] > 1:
                gone[i : i + length] = True
        edge = np.flatnonzero(np.diff(np.concatenate([[0], gone.view(np.int8), [0]])))
        out.append((len(t), int(gone.sum()), len(edge) // 2, np.frombuffer(t, np.uint8)[~gone].tobytes()))
    return out


def test_repeats_against_brute_force(docs_of, prose):
    passage, short = prose(60, 7)[:240], prose(60, 8)[:199]
    texts = [prose(80, 20), passage, "x" + passage + "y", prose(30, 21) + passage[:200] + prose(20, 22), passage[20:], short + "a", short + "b", "ab" * 300, prose(70, 23) + prose(70, 23), "é" * 150, "", None, prose(80, 20), prose(20, 30) + passage + prose(9, 31) + passage]
    docs = docs_of(list(enumerate(texts)), extra=True)
    got = {r["sha"]: r for r in (x.asDict() for x in rr.remove_repeats(docs).collect())}
    blobs = [(t or "").encode() for t in texts]
    for t, (n, removed, spans, kept) in zip(blobs, brute_repeats(blobs)):
        r = got[hashlib.sha256(t).digest()]
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"])) == (n, removed, spans, kept)
        assert sum(s["upto"] - s["from"] for s in r["spans"]) == removed
    assert rr.remove_repeats(docs_of([])).count() == 0


def shingles(t, k):
    w = lower(t).split()
    return {" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def brute_links(rows, k, percent):
    sets = [(d, shingles(t, k)) for d, t in rows]
    root = {d: d for d, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, (a, s) in enumerate(sets):
        for b, t in sets[:i]:
            if s and t and 100 * len(s & t) >= percent * len(s | t):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {d: find(d) for d in root}


@pytest.mark.parametrize(("k", "percent"), [(3, 90), (5, 80)])
def test_jaccard_join_against_brute_force(docs_of, prose, k, percent):
    rows, n = [], 0
    for base in range(6):
        words = prose(120 + 40 * base, 50 + base).split()
        for copy in range(12):  # chains: each copy differs from the one before in one more place
            w = list(words)
            for j in range(copy):
                w[(17 * j + 5) % len(w)] = f"edit{base}{j}"
            rows.append((n, " ".join(w)))
            n += 1
    rows += [(n + i, t) for i, t in enumerate([None, "", "one", "One", "one two", prose(6, 90), prose(6, 90) + " x"])]
    got = {r["doc"]: (r["n"], r["root"]) for r in jj.linked(docs_of(rows, extra=True), k, percent).collect()}
    want = brute_links(rows, k, percent)
    assert {d: r for d, (_, r) in got.items()} == want
    assert all(got[d][0] == len(shingles(t, k)) for d, t in rows)
    assert jj.linked(docs_of([]), k, percent).count() == 0


def test_prefixes_keep_the_promise():
    """Similar sets share at least min(l, l') prefix shingles."""
    rng = np.random.default_rng(5)
    counts = rng.integers(0, 50, jj.SKETCH)
    for _ in range(60):
        base = rng.integers(0, 2**62, 200).astype(np.uint64)
        other = base.copy()
        other[rng.choice(200, int(rng.integers(0, 12)), replace=False)] = rng.integers(0, 2**62, 1).astype(np.uint64)
        sets = [np.unique(base), np.unique(other)]
        l, tok = jj.adaptive_prefixes(np.concatenate(sets), np.cumsum([len(s) for s in sets]), counts, 90)
        shared = len(np.intersect1d(*sets))
        if 100 * shared >= 90 * (len(sets[0]) + len(sets[1]) - shared):
            assert len(np.intersect1d(tok[0], tok[1])) >= min(l)


def test_edges_of_the_join(docs_of, prose):
    rows = edge_rows(prose)
    got = jj.linked(docs_of(rows)).toPandas()
    assert len(got) == len(rows)
    root = {int(r.doc): int(r.root) for r in got.itertuples() if r.doc == r.doc}
    assert root[1] == 1 and root[2] == 2 and root[5] == 4 and root[6] == 4 and root[9] == 9
    kept = jj.keep_one_of_each(docs_of(rows)).toPandas()
    assert set(kept["doc_id"].dropna()) == {1, 2, 3, 4, 7, 8, 9, 10}


@pytest.mark.parametrize(("block", "hot"), [(2, 4096), (5, -1000), (128, 10)])
def test_chains_of_near_copies_in_small_blocks(docs_of, prose, monkeypatch, block, hot):
    """Each text is similar to its next few neighbours only, so hubs join a part and posting lists span many blocks; with
    no, all or some shingles taken as frequent."""
    monkeypatch.setattr(jj, "BLOCK", block)
    monkeypatch.setattr(jj, "HOT", hot)
    rows, ids = [], np.random.default_rng(5).permutation(120).tolist()
    for chain in range(3):
        base, other = prose(120, 40 + chain).split(), prose(120, 50 + chain).split()
        rows += [(ids.pop(), " ".join(other[:i] + base[i:])) for i in range(0, 40)]
    want = brute_links(rows, 3, 90)
    assert {r["doc"]: r["root"] for r in jj.linked(docs_of(rows)).collect()} == want


def test_groups_of_pairs_follow_the_pairs_and_not_the_bytes(spark, docs_of, prose, monkeypatch):
    lists = spark.createDataFrame([(1, 5000), (2, 3)], "tok long, df long")
    assert jj.pair_groups(lists, 4) >= 5000**2 / 2 / jj.GROUP_PAIRS and jj.pair_groups(lists.limit(0), 4) == 4
    # short texts that share two shingles of four or five; every fourth also has a near copy
    docs = docs_of([(i, "a b c d " + prose(1 + i // 4 % 9, i // 4)) for i in range(120)])
    seen = lambda: sorted(map(tuple, jj.linked(docs, 3, 50).select("doc", "n", "root").collect()))
    usual = seen()
    monkeypatch.setattr(jj, "GROUP_PAIRS", 10)
    assert seen() == usual and len({r for _, _, r in usual}) > 1
