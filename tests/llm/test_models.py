"""Language-model scoring, language identification, URL filter, pieces."""

import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from rankviews.llm import language_id as li
from rankviews.llm import piece_codec as pc
from rankviews.llm import ppm_scoring as ppm
from rankviews.llm import url_filter as uf

from llm_helpers import edge_rows


def build(texts, order):
    g, n = ppm.gram_counts(texts, order)
    ctx = {k: np.unique((g >> np.uint64(8)) & np.uint64((1 << (8 * k)) - 1)) for k in range(1, order + 1)}
    return ppm.Trie(g, np.full(len(g), order), n.astype(float), ctx, order)


def brute_score(texts, order, t):
    nodes = defaultdict(Counter)
    pad = b"\xff" * order
    for x in texts:
        full = pad + x + b"\xff"
        for i in range(order, len(full)):
            for k in range(order + 1):
                nodes[full[i - k : i]][full[i]] += 1
    full, out = pad + t + b"\xff", 0.0
    for i in range(order, len(full)):
        gone, done = set(), False
        for k in range(order, -1, -1):
            left = {c: m for c, m in nodes.get(full[i - k : i], {}).items() if c not in gone}
            if not left:
                continue
            total = sum(left.values())
            if full[i] in left:
                out += math.log10((left[full[i]] - ppm.DISCOUNT) / total)
                done = True
                break
            out += math.log10(ppm.DISCOUNT * len(left) / total)
            gone |= set(left)
        if not done:
            out -= math.log10(256 - len(gone))
    return out


@pytest.mark.parametrize("order", [1, 3, 6])
def test_partial_matching_against_dictionaries(order):
    train = [b"abracadabra", b"banana band", b"the cat sat on the mat"] * 3
    trie = build(train, order)
    for t in (b"abra", b"", b"zzz the cat", "日本".encode(), b"banana"):
        assert trie.score([t])[0] == pytest.approx(brute_score(train, order, t), rel=1e-5)
    many = trie.score([b"abra", b"", b"cat"])
    assert many == pytest.approx([brute_score(train, order, t) for t in (b"abra", b"", b"cat")], rel=1e-5)


def test_probabilities_sum_to_one():
    trie = build([b"abcab", b"bca"], 2)
    strange = 256 - (trie.cost.shape[1] - 1)
    p = 10.0 ** trie.cost.astype(float)
    assert p[:, :-1].sum(1) + strange * p[:, -1] == pytest.approx(np.ones(trie.nodes), rel=1e-5)


def test_adaptive_code_learns():
    r = random.Random(1)
    assert ppm.adaptive_bits(b"abcabcabc" * 20) < ppm.adaptive_bits(bytes(r.randrange(97, 123) for _ in range(180))) / 4


def test_scores_of_documents(docs_of, prose):
    rows = edge_rows(prose) + [(20 + i, prose(50, i)) for i in range(30)]
    got = ppm.score_documents(docs_of(rows, extra=True)).toPandas()
    assert len(got) == len(rows) and (got["score"] < 0).all() and np.isfinite(got["base_score"]).all()
    assert ppm.score_documents(docs_of([])).count() == 0


def test_every_context_of_the_corpus_counts(docs_of):
    r = random.Random(5)
    rows = [(i, "".join(r.choice("abcdefghijklmnopqrst ") for _ in range(4000))) for i in range(25)] + [(99, ""), (None, "ab é")]
    train = [(t or "").encode() for i, t in rows if i is None or zlib.crc32(str(i).encode()) % 10]
    assert len({t[i - k : i] for t in train for k in range(1, 6) for i in range(k, len(t))}) > 100_000
    got = {x["doc_id"]: x["score"] for x in ppm.score_documents(docs_of(rows)).collect()}
    want = {i: s for (i, _), s in zip(rows, brute_scores(train, ppm.ORDER, [t.encode() for _, t in rows]))}
    assert got == pytest.approx(want, rel=1e-5)


def brute_scores(train, order, texts):
    """brute_score for many texts: its counts are taken once."""
    nodes = defaultdict(Counter)
    for x in train:
        full = b"\xff" * order + x + b"\xff"
        for i in range(order, len(full)):
            for k in range(order + 1):
                nodes[full[i - k : i]][full[i]] += 1
    out = []
    for t in texts:
        full, bits = b"\xff" * order + t + b"\xff", 0.0
        for i in range(order, len(full)):
            gone: set = set()
            for k in range(order, -1, -1):
                left = {c: m for c, m in nodes.get(full[i - k : i], {}).items() if c not in gone}
                if full[i] in left:
                    bits += math.log10((left[full[i]] - ppm.DISCOUNT) / sum(left.values()))
                    break
                if left:
                    bits += math.log10(ppm.DISCOUNT * len(left) / sum(left.values()))
                    gone |= set(left)
            else:
                bits -= math.log10(256 - len(gone))
        out.append(bits)
    return out


LANGS = {"xa": "ka ro mi ta lo".split(), "yb": "sche ung ich der zwo".split(), "zc": "été où çà aux que".split()}


def sentence(lang, seed, n=30):
    r = random.Random(seed)
    return " ".join("".join(r.choice(LANGS[lang]) for _ in range(r.randint(1, 3))) for _ in range(n))


def test_language_id(docs_of):
    train = docs_of([(i, sentence(lang, i), lang) for i, lang in enumerate(list(LANGS) * 60)])
    model = li.fit(train)
    fresh = [(i, sentence(lang, i), lang) for i, lang in enumerate(list(LANGS) * 20, start=1000)]
    got = {r["doc_id"]: r for r in li.predict(docs_of(fresh, extra=True), model).collect()}
    assert np.mean([got[i]["lang_pred"] == lang for i, _, lang in fresh]) >= 0.98
    odd = {r["doc_id"]: r for r in li.predict(docs_of([(1, None), (2, ""), (3, "12 !!"), (4, "ka" * 50_000)]), model).collect()}
    assert [odd[i]["lang_pred"] for i in (1, 2, 3)] == ["und"] * 3 and odd[1]["score"] == 0.0 and odd[3]["rejected"] and odd[4]["lang_pred"] == "xa"
    assert li.keep_identified(train).count() == 180
    none = docs_of([(1, "ka ro", None)])
    assert li.fit(none) is None and li.predict(none, None).first()["lang_pred"] == "und" and li.keep_identified(none).count() == 0


def test_only_the_fitted_model_comes_to_the_driver(docs_of, monkeypatch):
    from pyspark.sql.classic.dataframe import DataFrame

    rows, plain = [], DataFrame.toArrow
    monkeypatch.setattr(DataFrame, "toArrow", lambda df: (rows.append(plain(df)), rows[-1])[1])
    model = li.fit(docs_of([(i, sentence(lang, i), lang) for i, lang in enumerate(list(LANGS) * 60)]))
    assert [t.num_rows for t in rows] == [1] and model.languages == sorted(LANGS)


def test_held_out_is_never_read(docs_of):
    assert "crc32" in str(li.held_out())


def test_url_rules():
    cases = {
        "http://a.b.net/x": "net/", "https://example.net/en/1": "example.net/en/", "http://sub.example.net/en/": "example.net/en/", "http://example.net/fr/": "net/", "http://xexample.com/de/1": None,
        "http://m.example.com/de/1?q": "example.com/de/", "http://q.ORG/fr/a": "org/fr/", "http://q.org/FR/a": None, "http://q.org": None, "ftp://net": None, "net/x": None, "http://net/": "net/",
    }
    for url, rule in cases.items():
        got = uf.matching_rule(*uf.split_url(url))
        assert (got and got[1] + got[2]) == rule, url
    assert uf.split_url(None) == ("", "") and uf.split_url("http://A.B?x/y#z") == ("a.b", "") and uf.split_url("x://h/p?q") == ("h", "/p")


def test_url_verdicts(spark):
    pages = spark.createDataFrame([(1, "http://cheappillsonline.com/x"), (2, "http://www.libraryguide.com/books"), (3, None), (4, "http://m.ads-track.example.com/en/1"), (5, "")], "page_id long, url string").selectExpr("*", "1 as host", "2 as rule")
    got = {r["page_id"]: r["verdict"] for r in uf.filter_urls(pages).collect()}
    assert got == {1: "block", 2: "allow", 3: "allow", 4: "block", 5: "allow"}
    assert uf.HostJudge().segment("cheappills") == ["cheap", "pills"]
    names = {"hotel-adult-education.edu": "allow", "freeshipping.com": "allow", "essex-news.co.uk": "allow", "casino-win.example.com": "block"}
    fresh = spark.createDataFrame([(i, f"http://{h}/") for i, h in enumerate(names)], "page_id long, url string")
    assert {r["host"]: r["verdict"] for r in uf.filter_urls(fresh).collect()} == names


def test_url_words_and_labels_come_from_the_table(spark):
    urls = [f"http://zorb.q{i}.net/x" for i in range(30)] + [f"http://mellow.q{i}.org/fr/x" for i in range(30)] + ["http://zorb.example.com/en/1", "http://mellow.example.com/en/1", "http://zorbmellow.com/"]
    got = {r["url"]: r for r in uf.filter_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")).selectExpr("*", "'http://' || host || path as url").collect()}
    assert len(got) == len(urls)
    assert got["http://zorbmellow.com/"]["tokens"] == ["zorb", "mellow"]
    assert (got["http://zorb.example.com/en/1"]["verdict"], got["http://mellow.example.com/en/1"]["verdict"]) == ("block", "allow")


def unigram_processor(trie):
    sentencepiece = pytest.importorskip("sentencepiece")
    from sentencepiece import sentencepiece_model_pb2 as pb

    model = pb.ModelProto()
    model.ParseFromString(open(pc.default_vocabulary(), "rb").read())
    model.trainer_spec.model_type = 1
    for piece, s in zip(model.pieces, trie.score):
        if piece.type == 1:
            piece.score = float(s)
    return sentencepiece.SentencePieceProcessor(model_proto=model.SerializeToString())


def test_pieces_against_the_library(prose):
    trie = pc.PieceTrie(open(pc.default_vocabulary(), "rb").read())
    sp, coder = unigram_processor(trie), pc.Encoder(trie)
    texts = [prose(50, i) for i in range(20)] + ["", "a", "  a  b ", "日本語テスト 𝔘nicode", "\n\nx\ty", "🙂🙂 q", "x" * 300 + "é" * 50, "naïve—coöp", "$$$ %%% **", "z" * 70 + "🙂"]
    worth = lambda ids: sum(trie.score[i] if trie.score[i] else 0 for i in ids)
    for t, ids in zip(texts, coder([t.encode() for t in texts])):
        other = sp.encode(t)
        assert list(ids) == other or worth(ids) == pytest.approx(worth(other), abs=1e-3)  # equal best paths may differ
        assert trie.decode(ids).decode() == t
    for w in ("hello", "🙂x", "ab" * 40):
        assert list(trie._one(w.encode())) == list(trie._many([w.encode()], np.array([len(w.encode())]))[0])


def test_codec_over_a_table(docs_of, prose):
    rows = edge_rows(prose)
    got = pc.encode(docs_of(rows, extra=True))
    assert got.where("not round_trip").count() == 0 and got.count() == len(rows)
    back = {r["doc_id"]: r["text"] for r in pc.decode(got).collect()}
    assert back[8] == dict(rows)[8] and back[1] == "" and back[4] == dict(rows)[4]
    assert not pc.encode(docs_of([(1, "a▁b")])).first()["round_trip"]
    assert pc.encode(docs_of([])).count() == 0
