"""Licence scan, HTML extraction, decontamination, the pipeline."""

import random
import subprocess
import sys
from collections import Counter

import numpy as np
import pytest
from helpers import rows_of

from rankviews.llm import decontaminate as dc
from rankviews.llm import html_text as ht
from rankviews.llm import license_scan as ls

from llm_helpers import edge_rows


def test_license_scan(docs_of, spark, sf_dir, duck):
    rows = [(1, "GNU General Public License, gnu general public\nlicense v2"), (2, "Licensed CC-BY 4.0; MIT License"), (3, None), (4, "gnu general license"), (5, "under the Apache license. All rights reserved."), (6, "Redistribution and use in source and binary forms are permitted"), (7, "Redistribution and use in source and binary forms. Neither the name of x"), (8, "cc"), (9, "mit" * 5000)]
    got = {r["doc_id"]: r for r in ls.scan_licenses(docs_of(rows, extra=True)).collect()}
    assert (got[1]["n_base"], got[1]["first_word"], got[1]["last_word"], got[1]["base_labels"], got[1]["n_words"]) == (2, 0, 4, "gpl", 9)
    assert got[2]["labels"] == "cc-by,mit" and got[3]["n_words"] == 0 and got[3]["first_word"] is None and got[3]["score"] == 0
    assert got[4]["labels"] == "" and got[5]["labels"] == "all-rights-reserved,apache" and got[6]["labels"] == "" and got[7]["labels"] == "bsd"
    assert ls.scan_licenses(docs_of([])).count() == 0
    plan = ls.scan_licenses(docs_of(rows))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert rows_of(ls.op1_license_scan(spark, sf_dir).toPandas()) == rows_of(duck.execute(ls.SQL["op1_license_scan"]).df())


PAGE = """<!DOCTYPE html><html><head><title>t</title><style>p{}</style><script>var t="</p><p>no</p>";</script></head><body>
<nav><ul><li><a href="/a">Home</a></li><li><a href="/b">News</a></li></ul></nav><div class="ad">Buy this now and save a lot of money today.</div>
<div id="sidebar"><p>Other stories you may like to read.</p></div>
%s<form><input><p>Sign up</p></form><section class="comments"><p>First! A reader comment of some length that is not content.</p></section><footer>&copy; site</footer></body></html>"""


@pytest.mark.parametrize("shell", ["<article>%s</article>", "<div class=\"content\"><div>%s</div></div>", "<main>%s</main>"])
def test_html(shell):
    body = "<h1>A title &amp; more</h1><p>First <b>bold</b>\n   text with a <a href='#'>link</a> inside.<p>Second &#233;t&eacute; block, unclosed<ul><li>one<li>two</ul><p>Last block of text with a few more words.</p>"
    assert ht.extract(PAGE % (shell % body)) == "A title & more\nFirst bold text with a link inside.\nSecond été block, unclosed\none\ntwo\nLast block of text with a few more words."


def test_html_edges(spark):
    assert ht.extract(None) == ht.extract("") == ht.extract("<html></html>") == ""
    assert ht.extract("plain words") == "plain words" and ht.extract("<p>a<!-- x <p>b</p> -->c") == "ac"
    assert ht.extract("<div>" * 3000 + "deep" + "</div>" * 3000) == "deep"
    pages = spark.createDataFrame([(1, "u", None), (2, None, "<p>x</p>"), (2, None, "<p>x</p>")], "page_id long, url string, html string").selectExpr("*", "1 as text", "2 as n_chars")
    assert sorted((r["page_id"], r["text"], r["n_chars"]) for r in ht.extract_text(pages).collect()) == [(1, "", 0), (2, "x", 1), (2, "x", 1)]


def test_html_on_pages(duck):
    """The pages of the tables: article blocks by their tags."""
    import html
    import re

    for (page,) in duck.execute("SELECT html FROM pages").fetchall():
        article = re.search(r"<article>(.*?)</article>", page, re.S)[1]
        blocks = [" ".join(html.unescape(re.sub(r"<[^>]+>", "", b.replace("<br>", " "))).split()) for b in re.split(r"</?(?:p|h1)>", article)]
        assert ht.extract(page) == "\n".join(b for b in blocks if b)


def test_hamming_index_finds_all_within_the_radius():
    rng = np.random.default_rng(2)
    prints = rng.integers(0, 2**63, 300).astype(np.uint64)
    index = dc.HammingIndex(prints)
    for _ in range(200):
        q = prints[rng.integers(300)]
        for b in rng.choice(64, int(rng.integers(0, 30)), replace=False):
            q ^= np.uint64(1) << np.uint64(b)
        want = np.flatnonzero(np.bitwise_count(prints ^ q) <= dc.RADIUS)
        assert index.within(q).tolist() == want.tolist()


def brute_items(text, items):
    words, out = dc.words_of(text), {}
    for i, t in items:
        w = dc.words_of(t)
        k = min(5, len(w))
        bag = Counter(tuple(w[j : j + k]) for j in range(len(w) - k + 1))
        for s in range(len(words) - len(w) + 1):
            part = words[s : s + len(w)]
            other = Counter(tuple(part[j : j + k]) for j in range(len(part) - k + 1))
            shared = sum((bag & other).values())
            if w and shared / (sum(bag.values()) + sum(other.values()) - shared) >= 0.8:
                out[i] = True
    return sorted(out)


def test_pairs_near_the_threshold_are_candidates():
    vocab = [f"w{i}" for i in range(5000)]
    r, pairs = random.Random(11), []
    while len(pairs) < 1500:
        item = r.sample(vocab, r.randint(30, 70))
        at = r.randrange(len(item))
        text = item[:at] + r.sample(vocab, 1) + item[at + 1 :]
        a, b = ({tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (item, text))
        if 0.8 <= len(a & b) / len(a | b) < 0.86:
            pairs.append((" ".join(item), " ".join(text)))
    index, known = dc.Benchmark([(i, x) for i, (x, _) in enumerate(pairs)]), {}
    missed = [i for i, (_, t) in enumerate(pairs) if i not in {m[0] for m in index.matches(t, known)}]
    assert not missed


def test_decontamination_against_brute_force(docs_of, spark, prose):
    items = [(i, prose(20 + 5 * i, 200 + i)) for i in range(8)] + [(90, "two words"), (91, ""), (92, None)]
    rows, r = [], random.Random(4)
    for n in range(40):
        words = prose(150, 300 + n).split()
        if n % 2:
            w = (items[n % 8][1] or "").split()
            if n % 4 == 3:
                w[r.randrange(len(w))] = "changed"
            at = r.randrange(len(words))
            words[at:at] = w
        rows.append((n, " ".join(words).capitalize()))
    rows += [(100, None), (101, ""), (102, "some two words here")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {x["doc_id"]: sorted(h["item_id"] for h in x["hits"]) for x in dc.contaminated(docs_of(rows, extra=True).drop("hits"), bench).collect()}
    assert got == {d: brute_items(t, items) for d, t in rows}
    clean = dc.keep_clean(docs_of(rows), bench)
    assert {x["doc_id"] for x in clean.collect()} == {d for d, h in got.items() if not h}
    assert dc.contaminated(docs_of([]), bench).count() == 0
    assert dc.keep_clean(docs_of(rows), bench.limit(0)).count() == len(rows)


def test_pipeline_stages_against_brute_force(spark, sf_dir, tmp_path):
    import corpus_pipeline as cp

    from test_dedup import brute_links, lower

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(120).cache()
    ids = lambda df: {r["doc_id"] for r in df.select("doc_id").collect()}
    kept = cp.language(spark, docs, sf_dir)
    assert kept.columns == docs.columns and len(ids(kept)) >= 0.98 * docs.count()
    one = cp.exact(spark, docs, sf_dir)
    best = {}
    for r in docs.collect():
        best[lower(r["text"])] = max(best.get(lower(r["text"]), -1), r["doc_id"])
    assert ids(one) == set(best.values()) and one.columns == docs.columns
    near = cp.near(spark, docs, sf_dir)
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    assert ids(near) == set(brute_links(rows, 5, 80).values()) and near.columns == docs.columns
    clean = cp.benchmarks(spark, docs, sf_dir)
    items = [tuple(r) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    assert ids(clean) == {d for d, t in rows if not brute_items(t, items)} and clean.columns == docs.columns
    assert cp.pieces(spark, docs, sf_dir).where("round_trip").count() == docs.count()


def test_nothing_else_imports_the_package():
    code = "import sys; sys.modules['rankviews.llm'] = None; import rankviews.registry, rankviews.workloads, __spark_entry__ as e; assert len(e.queries()) > 100 and 'pipeline' not in e.queries()"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=__file__.rsplit("/tests/", 1)[0])


def test_edge_rows_everywhere(docs_of, prose):
    rows = edge_rows(prose)
    assert ls.scan_licenses(docs_of(rows)).count() == len(rows)
