"""Odd rows through every operator: nulls in any column, empty and very long texts, ties, repeats, clashing names."""

import html as entities
import math

import pytest
from helpers import rows_of
from llm_helpers import edge_rows

from rankviews.llm import decontaminate as dc
from rankviews.llm import exact_dedup as ed
from rankviews.llm import html_text as ht
from rankviews.llm import jaccard_join as jj
from rankviews.llm import language_id as li
from rankviews.llm import license_scan as ls
from rankviews.llm import piece_codec as pc
from rankviews.llm import ppm_scoring as ppm
from rankviews.llm import repeat_removal as rr
from rankviews.llm import url_filter as uf


@pytest.fixture(scope="module")
def odd(docs_of, prose):
    return docs_of([(r[0], r[1], None if i % 5 == 0 else "en") for i, r in enumerate(edge_rows(prose))], extra=True)


def ids(df):
    return sorted((r[0] is not None, r[0] or 0) for r in df.select("doc_id").collect())


def test_every_row_comes_out(odd):
    want = ids(odd)
    assert ids(ls.scan_licenses(odd)) == want
    assert ids(li.predict(odd, li.fit(odd))) == want
    assert ids(ppm.score_documents(odd)) == want
    assert ids(dc.contaminated(odd, odd.sparkSession.createDataFrame([(1, "no such words anywhere")], "item_id long, text string"))) == want
    assert ids(pc.encode(odd)) == want and pc.encode(odd).where("not round_trip").count() == 0
    assert ids(ed.exact_dedup(odd)) == want
    assert ids(jj.linked(odd).withColumnRenamed("doc", "doc_id")) == want


def test_keepers_keep_columns_and_their_values(odd):
    bench = odd.sparkSession.createDataFrame([(1, "no such words anywhere"), (None, "x"), (2, None)], "item_id long, text string")
    for kept in (li.keep_identified(odd), ed.keep_exact(odd), jj.keep_one_of_each(odd), dc.keep_clean(odd, bench)):
        assert kept.columns == odd.columns
        assert {(r["tok"], r["chunk"], r["sha"], r["doc"], r["g"], r["hits"], r["keep_id"]) for r in kept.collect()} <= {(1, 2, "x", 3, 4, 5, "q")}
    assert dc.keep_clean(odd, bench).count() == odd.count()


def test_empty_tables(docs_of):
    none = docs_of([])
    assert li.keep_identified(none).count() == ed.keep_exact(none).count() == jj.keep_one_of_each(none).count() == 0
    assert ppm.score_documents(none).count() == pc.encode(none).count() == rr.remove_repeats(none).count() == 0


def test_repeats_with_odd_rows(spark, docs_of, prose, tmp_path):
    rows = [(1, None), (2, ""), (None, prose(60, 7)), (None, prose(60, 7)), (5, prose(30_000, 99)), (5, prose(30_000, 99)), (6, "short")]
    docs_of(rows).write.parquet(f"{tmp_path}/documents.parquet")
    got = rr.op9_repeat_removal(spark, str(tmp_path)).collect()
    assert len(got) == len(rows)
    gone = {(r["doc_id"], r["n_bytes"]): r["n_removed"] for r in got}
    assert gone[5, len(prose(30_000, 99))] == len(prose(30_000, 99)) and gone[None, len(prose(60, 7))] == len(prose(60, 7)) and gone[6, 5] == gone[1, 0] == 0


def test_languages_of_odd_texts(docs_of):
    train = docs_of([(i, t * 20, lang) for i in range(60) for t, lang in (("ka ro mi ta ", "xa"), ("sche ung ich ", "yb"))])
    model = li.fit(train)
    long = "ka ro mi ta " * 60_000  # several blocks
    texts = {1: "😀😀", 2: "𝟙𝟚", 3: "𐐨𐑀", 4: long, 5: "12. , !", 6: "ka ro\n\n   mi ta", 7: " sche", 8: None}
    got = {r["doc_id"]: r for r in li.predict(docs_of(list(texts.items()), extra=True), model).collect()}
    assert {i for i, r in got.items() if r["lang_pred"] == "und"} == {1, 2, 5, 8}
    assert got[4]["lang_pred"] == got[6]["lang_pred"] == "xa" and got[7]["lang_pred"] == "yb"
    alone = {i: li.predict(docs_of([(i, t)]), model).first()["score"] for i, t in texts.items()}
    assert all(math.isclose(alone[i], got[i]["score"], rel_tol=1e-9) for i in texts)  # whatever stands beside it


def test_blocks_of_a_long_text_count_every_feature_once(monkeypatch):
    text = " Ça va,  l'été!  " * 40
    whole = li.Features().bag(text)
    monkeypatch.setattr(li, "PIECE", 37)
    cut = li.Features().bag(text)
    assert (whole[0] == cut[0]).all() and (whole[1] == cut[1]).all()


def test_rejection_is_bounded_by_the_kept_rows(docs_of):
    train = docs_of([(i, t * 20, lang) for i in range(60) for t, lang in (("ka ro mi ta ", "xa"), ("sche ung ich ", "yb"))])
    assert 0 < li.fit(train).reject <= li.REJECT
    assert li.keep_identified(train).count() == train.count()


def test_held_out_rows_do_not_move_the_model(docs_of, spark, tmp_path):
    rows = [(i, ("ka ro mi ta " if i % 2 else "sche ung ich ") * 9, "xa" if i % 2 else "yb") for i in range(120)]
    got = []
    for name, spoil in (("a", False), ("b", True)):
        docs = docs_of(rows)
        if spoil:  # other labels on held-out rows
            docs = docs.withColumn("lang", ls.F.when(li.held_out(), ls.F.lit("zz")).otherwise(ls.F.col("lang")))
        docs.write.parquet(f"{tmp_path}/{name}/documents.parquet")
        got.append(sorted((r["doc_id"], r["held_out"], r["lang_pred"], r["score"]) for r in li.op4_language_id(spark, f"{tmp_path}/{name}").collect()))
    assert got[0] == got[1] and {r[1] for r in got[0]} == {True, False}


def test_benchmark_in_several_blocks(docs_of, spark, prose, monkeypatch):
    items = spark.createDataFrame([(i, prose(20, 500 + i)) for i in range(12)] + [(3, prose(21, 900)), (None, prose(9, 1))], "item_id long, text string")
    rows = [(i, f"{prose(15, i)} {prose(20, 500 + i % 14)} {prose(15, 70 + i)}") for i in range(28)]
    want = sorted(map(str, dc.contaminated(docs_of(rows), items).select("doc_id", "hits").collect()))
    monkeypatch.setattr(dc, "MAX_INDEX_BYTES", 10_000)
    assert len(list(dc.item_blocks(items))) > 2
    assert sorted(map(str, dc.contaminated(docs_of(rows), items).select("doc_id", "hits").collect())) == want
    named = dc.contaminated(docs_of(rows, extra=True), items, "found")
    assert "hits" in named.columns and named.where("hits = 5").count() == len(rows)


def test_urls_that_are_odd(spark):
    long = "http://" + "ab" * 30_000 + ".com/" + "cd/" * 2_000
    rows = [(1, None), (2, ""), (3, "http://"), (None, "http://a.net/"), (4, long), (4, long), (5, "://x"), (6, "http://Ü.org/fr/ß")]
    pages = spark.createDataFrame(rows, "page_id long, url string").selectExpr("*", "1 as host", "2 as chunk", "3 as run")
    got = uf.filter_urls(pages).collect()
    assert len(got) == len(rows) and {r["verdict"] for r in got} == {"allow", "block"}
    assert uf.filter_urls(pages.limit(0)).count() == 0


def test_base_columns_of_scores_equal_sql(spark, sf_dir, duck):
    got = ppm.op3_ppm_scoring(spark, sf_dir).drop("score").toPandas()
    assert rows_of(got) == rows_of(duck.execute(BASE_SQL).df())


BASE_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w, crc32 FROM documents JOIN crc USING (doc_id)),
t AS (SELECT doc_id, crc32 % 10 = 0 AS held_out, unnest(w || ['<end>']) AS tok FROM d),
c AS (SELECT tok, count(*) AS c FROM t WHERE NOT held_out GROUP BY tok),
n AS (SELECT sum(c) AS n, count(*) AS v FROM c)
SELECT doc_id, held_out, count(*) AS n_tokens, count(c) AS n_known, CAST(max(n) AS BIGINT) AS train_tokens,
       sum(log10((coalesce(c, 0) + 0.1) / (n + 0.1 * (v + 1)))) AS base_score
FROM t LEFT JOIN c USING (tok), n GROUP BY doc_id, held_out"""


@pytest.fixture(autouse=True, scope="module")
def crc(duck, sf_dir):
    import zlib

    import pandas as pd

    ids_ = duck.execute("SELECT DISTINCT doc_id FROM documents").df()["doc_id"]
    duck.register("crc", pd.DataFrame({"doc_id": ids_, "crc32": [zlib.crc32(str(i).encode()) for i in ids_]}))


# ---- pages -----------------------------------------------------------------------------------------------------

PARAS = [f"Paragraph {i} of the body with a fair number of words in it, so that it counts." for i in range(5)]
BODY = "".join(f"<p>{p}</p>" for p in PARAS)
NAV = "<nav><ul><li><a href=/a>Home</a><li><a href=/b>News</a><li><a href=/c>More</a></ul></nav>"
FOOT = "<footer>&copy; 2020 site</footer>"


@pytest.mark.parametrize(
    ("page", "want"),
    [
        (f"<body>{NAV}<div class='page has-sidebar'>{BODY}</div>{FOOT}", PARAS),
        (f"<body>{NAV}<div id=page class=with-comments><article><h1>T</h1>{BODY}</article></div>{FOOT}", ["T", *PARAS]),
        (f"<body><article><section class=legal>{BODY}</section></article>{FOOT}", PARAS),
        (f"<body><article><div class='entry-header'><h1>T</h1></div>{BODY}</article>", ["T", *PARAS]),
        (f"<body><div><p class='tags-explained'>Tags, explained in a few words.</p>{BODY}</div>", ["Tags, explained in a few words.", *PARAS]),
        (f"<body><svg width=3 /><article>{BODY}</article>", PARAS),
        (f"<body><svg><path d=1><title>x</title></svg><article>{BODY}</article>", PARAS),
        (f"<body><svg width=3><path/><article>{BODY}</article>", PARAS),
        (f"<head><title>x</title><body><div class=ad>Buy a lot now!</div><h1>T</h1>{BODY}<div class='comments'>{BODY}{BODY}</div>", ["T", *PARAS]),
        (f"<body><div class=header>Site <a href=/>home</a></div>{NAV}<div class=content><div class=header><h1>T</h1></div>{BODY}</div><div class=sidebar><p>Others.</p></div>", ["T", *PARAS]),
        (f"<body><div><a href=1>one</a> <a href=2>two</a> <a href=3>three</a></div><div>{BODY}</div><div>(c) site</div>", PARAS),
        (f"<body><form>{NAV}<div>{BODY}</div></form>", PARAS),
        (f"<body><article><h1>T</h1>{BODY}<div class='share-buttons'>Share</div><div class='ad-slot'>Buy</div></article><section id=comments>{BODY}{BODY}</section>", ["T", *PARAS]),
        (f"<body><table><tr><td>{NAV}</td><td><h1>T</h1>{BODY}</td></tr></table>", ["T", *PARAS]),
        (f"<body><h1>T</h1><div>{BODY}</div><p>Short end.</p>", ["T", *PARAS, "Short end."]),
        ("<body><div class=cookie-notice>We use cookies to serve you</div><h1>T</h1><p>tiny</p>", ["T", "tiny"]),
        ("<body>one line<br>two &lt;line&gt;<br>", ["one line two <line>"]),
        ("<body><p title='it is > b' don't>k</p>", ["k"]),
    ],
)
def test_what_an_article_keeps(page, want):
    assert ht.extract(page) == "\n".join(want)


@pytest.mark.parametrize("piece", ['<a href="x ', "<b>", "<p><b>", "<li>x", "<div><p>", "</i>", "<td>x", "<!-- ", "<script>", "&amp;", "<h1>a<p>"])
def test_time_is_linear_in_the_length(piece):
    import time

    begun = time.perf_counter()
    ht.extract(piece * (1_000_000 // len(piece)))
    assert time.perf_counter() - begun < 12


def brute_density(node, body):
    """Composite density by its definition: every figure counted again over all descendants."""
    def below(x):
        for c in x.children:
            if not isinstance(c, str):
                yield c
                yield from below(c)

    def text(x, linked=False):
        linked = linked or x.tag == "a"
        for c in x.children:
            if isinstance(c, str):
                yield len("".join(c.split())), linked
            else:
                yield from text(c, linked)

    inside, up = False, node.parent
    while up is not None:
        inside, up = inside or up.tag == "a", up.parent
    chars = sum(k for k, _ in text(node))
    links = sum(k for k, linked in text(node, inside) if linked)
    if not chars:
        return 0.0
    tags, link_tags = max(1, len(list(below(node)))), max(1, sum(x.tag == "a" for x in below(node)))
    share = sum(k for k, linked in text(body) if linked) / max(1, sum(k for k, _ in text(body)))
    base = math.log(chars / max(1, chars - links) * links + share * chars + math.e)
    return chars / tags * max(0.0, math.log(max(1.0, chars / max(1, links) * tags / link_tags)) / base)


def test_density_of_every_node_against_its_definition(duck):
    for (page,) in duck.execute("SELECT html FROM pages LIMIT 15").fetchall():
        root = ht.parse(page)
        ht._content(root)
        order = ht._measure(root)
        body = next(x for x in order if x.tag == "body")
        assert len(order) > 10 and all(math.isclose(x.density, brute_density(x, body), rel_tol=1e-9) for x in order)
        assert entities.unescape("&amp;") == "&"


def test_pipeline_on_odd_tables(spark, odd, sf_dir, tmp_path):
    import corpus_pipeline as cp

    spark.read.parquet(f"{sf_dir}/benchmark.parquet").write.parquet(f"{tmp_path}/benchmark.parquet")
    for docs in (odd.drop("hits"), odd.limit(0)):
        now = docs
        for name, stage in cp.STAGES:
            now = stage(spark, now, str(tmp_path))
            assert name == "piece_codec" or now.columns == docs.columns
        assert now.count() <= docs.count()


def test_scratch_can_be_cleaned(spark, docs_of, monkeypatch, tmp_path):
    from rankviews.llm import common

    monkeypatch.setattr(common, "scratch_root", lambda _: f"{tmp_path}/scratch")
    rows = docs_of([(1, "a b c"), (2, "d e")]).select(common.F.col("doc_id").alias("id"), common.F.lit(True).alias("flag"), "text")
    assert common.chunk_store(rows, 1000).count() > 0 and spark.catalog.listTables(pattern="rankviews_chunks_*")
    kept = common.stored(rows)
    common.forget(kept)
    common.clean_scratch(spark)
    assert not spark.catalog.listTables(pattern="rankviews_chunks_*") and not (tmp_path / "scratch").exists()
