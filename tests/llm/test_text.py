"""Language ID, quality rules, HTML extraction and search against brute force, SQL or held-out accuracy."""

import html
import re
from itertools import product

import duckdb
import numpy as np
from veilspark import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F

from veilspark.llm import langid, quality
from veilspark.llm.html_pages import END, MARK, labelled_pages
from veilspark.llm.html_text import TreeModel, content_marginals, extract_text, features, labels_of, main_text, trained_model
from veilspark.llm.html_tree import parse, walk
from veilspark.llm.queries import SQL
from veilspark.llm.topk import quantized, top_k

from .conftest import SF

VOCABULARY = P.path("byte_bpe_multi_50k.tiktoken")


@pytest.fixture(scope="module")
def index():
    return langid.PieceIndex(VOCABULARY)


def test_forward_sums_all_segmentations(index):
    rng = np.random.default_rng(0)
    probs = np.vstack([rng.random((len(index.pieces), 2)) * 1e-3, np.zeros((1, 2))])
    number = {p: i for i, p in enumerate(index.pieces)}

    def brute(w, j):
        total = 0.0
        for cuts in product((0, 1), repeat=len(w) - 1):
            parts, s = [], 0
            for i, c in enumerate(cuts, 1):
                if c:
                    parts.append(w[s:i])
                    s = i
            parts.append(w[s:])
            total += np.prod([probs[number[p], j] if p in number else 0.0 for p in parts])
        return np.log(total)

    words = [b" the", "é漢x".encode(), b"a", b" nation", b" zq"]
    got = langid.forward(index, words, probs)
    assert np.allclose(got, [[brute(w, j) for j in (0, 1)] for w in words])
    counts = langid.expected_counts(index, words, np.ones(len(words)), probs[:, 0])
    assert np.isclose(sum(counts[i] * len(p) for i, p in enumerate(index.pieces)), sum(map(len, words)))
    long = langid.forward(index, [b" " + b"xyzzy" * 400], probs)  # far below the least float
    assert np.isfinite(long).all()


def test_languages_of_held_out_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.train(docs.where(~langid.held_out(F.col("doc_id"))), VOCABULARY, documents=60)
    found = langid.predict(docs.where(langid.held_out(F.col("doc_id"))), model).join(docs.select("doc_id", "lang"), "doc_id")
    right, n = found.agg(F.avg((F.col("lang_pred") == F.col("lang")).cast("double")), F.count("*")).first()
    assert n > 200 and right > 0.98


def test_languages_of_odd_documents(odd, none, docs):
    model = langid.train(docs, VOCABULARY, documents=20)
    got = {r.doc_id: r for r in langid.predict(odd, model).collect()}
    assert all(got[i].lang_pred == "und" and got[i].score == 0 for i in (2, 3, 6, 9))
    assert all(got[i].lang_pred in model.languages and 0 < got[i].score <= 1 for i in (1, 4, 7, 10, 11, None))
    assert langid.predict(none, model).count() == 0
    kept = langid.keep_labelled(odd, model)
    assert kept.columns == odd.columns and {r.doc_id for r in kept.collect()} == {1, 4, 5, None, 7, 8, 10, 11, 12}
    with pytest.raises(ValueError):
        langid.train(none, VOCABULARY)


def test_quality_agrees_with_sql(spark):
    con = duckdb.connect()
    con.execute("create view documents as select * from '/root/testdata/sf0.01/documents.parquet'")
    want = con.execute(SQL["op6_quality_rules"]).fetchall()
    got = [tuple(r) for r in quality.quality(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).collect()]
    assert sorted(got) == sorted(want)


def brute_quality(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    grams = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    inside = {i + k for i, g in enumerate(grams) if grams.count(g) > 1 for k in range(5)}
    lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(inside)


def test_quality_of_odd_documents(odd, none, spark):
    small = odd.where("doc_id is null or doc_id not in (4, 5)")
    extra = spark.createDataFrame([(50, "a b c d e f a b c d e f a b c d e x"), (51, "same\nsame\n same\nsame"), (52, "# | $ & <b> *")], "doc_id long, text string")
    df = small.select("doc_id", "text").unionByName(extra)
    got = sorted(((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in quality.quality(df).collect()), key=str)
    assert got == sorted(((r.doc_id, *brute_quality(r.text)) for r in df.collect()), key=str)
    assert quality.quality(odd).count() == odd.count() and quality.quality(none).count() == 0


def test_order_of_rules_changes_no_verdict(docs):
    rows = quality.base_features(docs)
    rules = quality.default_rules()
    assert {r.name for r in quality.measured_order(docs, rules)} == {r.name for r in rules}
    a, b = (rows.select("doc_id", quality.cascade(x).alias("kept")) for x in (rules, rules[::-1]))
    assert a.exceptAll(b).isEmpty()


@pytest.fixture(scope="module")
def model():
    return trained_model(300)


def test_stray_end_tags_cost_no_climb():
    import time

    def took(n):
        began = time.perf_counter()
        parse("<div>" * n + "</p></i>" * n + "<b>" * n + "</u>" * n + "text")
        return time.perf_counter() - began

    assert took(20_000) < 3 and walk(parse("<div><p>a</div>b</p>c"))[-1].text == "c"


def test_marginals_equal_enumeration():
    source = "<div class='x'><p>one two</p><ul><li>three</li></ul></div>"
    nodes = walk(parse(source))
    names = sorted({f for x in nodes for f in features(x, x.parent)})
    rng = np.random.default_rng(1)
    m = TreeModel(dict(zip(names, rng.normal(size=len(names)), strict=True)), rng.normal(size=(3, 4)).tolist())
    from veilspark.llm.html_text import edge_kind

    place = {id(x): i for i, x in enumerate(nodes)}
    mass, total = np.zeros(len(nodes)), 0.0
    for ys in product((0, 1), repeat=len(nodes)):
        s = sum(y * sum(m.weights[f] for f in features(x, x.parent)) for x, y in zip(nodes, ys, strict=True))
        s += sum(m.edges[edge_kind(x)][2 * ys[place[id(x.parent)]] + y] for x, y in zip(nodes, ys, strict=True) if x.parent is not None)
        mass += np.array(ys) * np.exp(s)
        total += np.exp(s)
    assert np.allclose(m.beliefs(nodes)[0], mass / total)


def test_unseen_layouts(model):
    wrong = blocks = 0
    for source in labelled_pages(150, seed=977):
        nodes = walk(parse(source))
        labels = labels_of(nodes)
        got = model.beliefs(nodes)[0]
        for x, y, p in zip(nodes, labels, got, strict=True):
            if x.tag == "#text" and x.parent.tag != "title":
                blocks += 1
                wrong += (p >= 0.5) != bool(y)
    assert blocks > 2000 and wrong < 0.02 * blocks


def test_given_pages(spark, model):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    rows = {r.page_id: r.html for r in pages.collect()}

    def article(source):
        inner = source[source.index("<article>") + 9 : source.index("</article>")]
        blocks = [" ".join(html.unescape(re.sub(r"<[^>]+>", "", b)).split()) for b in re.split(r"</?(?:p|h1|br)[^>]*>", inner)]
        return "\n".join(b for b in blocks if b)

    got = {r.page_id: (r.text, r.n_chars) for r in extract_text(pages, model).collect()}
    assert got == {i: (article(s), len(article(s))) for i, s in rows.items()}


@pytest.mark.parametrize(
    ("source", "blocks"),
    [
        ("", []), ("plain words", ["plain words"]), ("<p>a<p>b", ["a", "b"]), ("<p>a &amp b&#33; &lt;x&gt;</p>", ["a & b! <x>"]), ("<script>var t='</p>';</script><p>x", ["x"]), ("<!-- <p>no</p> --><p>y", ["y"]),
        ("<ul><li>1<li>2</ul>z", ["1", "2", "z"]), ("<p>one<br>two</p>", ["one", "two"]), ("<p>in<b>li</b>ne   text\n here</p>", ["inline text here"]), ("<p title='a>b'>q</p>", ["q"]), ("<p>cut <b", ["cut"]), ("</div><p>x</p></p></body>", ["x"]),
    ],
)
def test_parser(source, blocks):
    assert [x.text for x in walk(parse(source)) if x.tag == "#text" and x.parent.tag != "title"] == blocks


def test_pages_with_odd_values(spark, model):
    df = spark.createDataFrame([(1, None, None, "x"), (2, "u", "", "x"), (None, "u", "<article><p>Some words of an article.</p></article>", "x"), (3, "u", "<p>" * 3000 + "deep", "x")], "page_id long, url string, html string, text string")
    got = {r.page_id: r for r in extract_text(df, model).collect()}
    assert got[1].text == got[2].text == "" and got[1].n_chars == 0 and got[None].text == "Some words of an article." and len(got) == 4
    assert extract_text(df.limit(0), model).count() == 0
    assert main_text(None, model) == "" and MARK != END and content_marginals("<p>x</p>", model)[0][0] == "x"


def brute_top(rows, k):
    out = []
    for i, q in rows:
        if i % 50 == 0:
            scored = sorted((-sum(a * b for a, b in zip(q, v, strict=True)), j) for j, v in rows if j != i and len(v) == len(q))
            out += [(i, r, j, -s) for r, (s, j) in enumerate(scored[:k], 1)]
    return out


@pytest.mark.parametrize(("n", "width", "high", "block"), [(400, 6, 3, 64), (300, 2, 1, 50), (120, 64, 40, 4096), (3, 4, 5, 10)])
def test_top_k_equals_brute_force(spark, n, width, high, block):
    rng = np.random.default_rng(n)
    rows = [(i, rng.integers(-high, high + 1, width).tolist()) for i in range(n)]
    df = spark.createDataFrame(rows, "vec_id long, v array<long>").repartition(3)
    got = sorted(tuple(r) for r in top_k(df, df.where("vec_id % 50 = 0"), 5, row_block=block, query_block=4).collect())
    assert got == brute_top(rows, 5)


def test_vectors_with_odd_values(spark):
    rows = [(0, [0.5, -0.25]), (1, None), (2, [None, 1.0]), (3, [float("nan"), 1.0]), (4, [float("inf"), 0.0]), (5, [0.1, 0.1]), (6, [0.1, 0.1]), (7, [1.0]), (None, [1.0, 1.0])]
    df = spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id long, embedding array<float>, v int")
    ready = quantized(df)
    assert sorted((r.vec_id, r.v) for r in ready.where("vec_id is not null").collect()) == [(0, [128, -64]), (5, [25, 25]), (6, [25, 25]), (7, [256])]
    assert [tuple(r) for r in top_k(ready, ready.where("vec_id % 50 = 0"), 5).orderBy("rank").collect()] == [(0, 1, 5, 1600), (0, 2, 6, 1600)]
    assert top_k(ready.limit(0), ready.limit(0), 5).count() == 0
