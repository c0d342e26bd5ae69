"""Operators against plain loops of their own method, and with the shortcuts that they must not rest on taken away."""

import hashlib
import math
import random
import re
from collections import Counter
from html.parser import HTMLParser

import numpy as np
import pytest
from pyspark.sql import functions as F

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def removed(texts, window=35):
    words = [WORD.findall(t or "") for t in texts]
    seen = Counter(tuple(w[k : k + window]) for w in words for k in range(len(w) - window + 1))
    return [sorted({j for k in range(len(w) - window + 1) if seen[tuple(w[k : k + window])] > 1 for j in range(k, k + window)}) for w in words]


def passages_table(spark):
    rng = random.Random(8)
    make = lambda n: " ".join(f"w{rng.randrange(5000)}" for _ in range(n))
    p, q = make(60), make(40)
    texts = [make(20) + " " + p + " " + make(30), make(5) + " " + p, p, q + " x " + q, make(80), p + " " + q, make(200), " ".join(p.split()[10:50]) + " " + make(9), None, "", "a " * 90]
    return texts, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


def test_passages_of_many_shards(spark):
    """A shard a few windows, a part a document: the same rows."""
    from scenecut.llm import phrases

    texts, docs = passages_table(spark)
    want = {i: len(x) for i, x in enumerate(removed(texts))}
    for sizes in ({}, {"shard_windows": 1, "part_docs": 1}, {"shard_windows": 7}):
        found = phrases.passages(docs, **sizes)
        got = docs.select("doc_id", phrases._key(F.col("text")).alias("k")).join(found, "k").collect()
        assert {r.doc_id: r.n_removed for r in got} == want, sizes


def test_the_automata_locate_passages(spark, monkeypatch):
    from scenecut.llm import phrases

    texts, docs = passages_table(spark)
    monkeypatch.setattr(phrases.Shard, "stream", lambda self, words: np.zeros(0, np.int64))
    got = {r.doc_id: r.n_removed for r in phrases.substring_dedup(docs).collect()}
    assert sum(got.values()) < sum(map(len, removed(texts))) / 2  # what holders repeat in themselves is left


def test_equal_hashes_of_different_words_remove_nothing(spark, monkeypatch):
    """All windows have one of four hashes: what goes still recurs."""
    from scenecut.llm import phrases

    texts, docs = passages_table(spark)
    real = phrases._grams
    monkeypatch.setattr(phrases, "_grams", lambda h, width, step: real(h, width, step) & np.uint64(3) if width == 35 else real(h, width, step))
    want = dict(enumerate(map(len, removed(texts))))
    got = {r.doc_id: r.n_removed for r in phrases.substring_dedup(docs).collect()}
    assert all(got[k] <= want[k] for k in want) and got[4] == got[6] == 0


def test_cnn_scores_are_those_of_plain_loops():
    from scenecut.llm import quality_cnn as Q

    rng = np.random.default_rng(3)
    net = Q.Network(rng.normal(size=(256, 3)).astype(np.float32), rng.normal(size=(Q.WIDTH, 3, 4)).astype(np.float32), rng.normal(size=4), rng.normal(size=8) / 9, 0.1)
    texts = [b"", b"a", b"some words of a text", bytes(rng.integers(32, 120, 1500, dtype=np.uint8)), bytes(rng.integers(32, 120, 513, dtype=np.uint8))]

    def slow(t):
        places = max(1, -(-len(t) // Q.STRIDE))
        padded = t + bytes(2 * Q.WIDTH)
        chunks = []
        for begin in range(0, max(1, places - (Q.CHUNK - Q.STEP) // Q.STRIDE), Q.STEP // Q.STRIDE):
            best = [-np.inf] * 4
            for x in range(begin, min(begin + Q.CHUNK // Q.STRIDE, places)):
                for f in range(4):
                    best[f] = max(best[f], sum(float(net.embedding[padded[x * Q.STRIDE + k]] @ net.filters[k, :, f]) for k in range(Q.WIDTH)))
            chunks.append([max(0.0, b + net.bias[f]) for f, b in enumerate(best)])
        x = [sum(c[f] for c in chunks) / len(chunks) for f in range(4)] + [max(c[f] for c in chunks) for f in range(4)]
        return 1 / (1 + math.exp(-(sum(a * b for a, b in zip(x, net.weights, strict=True)) + net.offset)))

    assert Q.scores(net, net.tables(), texts) == pytest.approx([slow(t) for t in texts], abs=1e-4)
    # values of a long text are taken in runs: the same, however long those are
    flat, bounds, _ = Q.laid_out([texts[3] * 20])
    whole = [np.maximum.reduceat(z, np.stack([s, e], axis=1).ravel())[::2] for _, z, s, e in Q.maxima(net.tables(), flat, bounds)]
    small = [np.maximum.reduceat(z, np.stack([s, e], axis=1).ravel())[::2] for _, z, s, e in Q.maxima(net.tables(), flat, bounds, 600)]
    assert len(small) > 10 and np.array_equal(np.concatenate(whole), np.concatenate(small))


class Plain(HTMLParser):
    """Blocks of well-formed pages by the standard library's parser."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.found, self.now, self.quiet = [], "", 0

    def flush(self):
        text = " ".join(self.now.split())
        self.found += [text] * bool(text)
        self.now = ""

    def handle_starttag(self, tag, attrs):
        self.quiet += tag in ("script", "style", "title", "form")
        if tag == "br":
            self.now += " "
        elif tag not in ("b", "a", "span", "math", "mi"):
            self.flush()

    def handle_endtag(self, tag):
        if tag not in ("b", "a", "span", "br", "math", "mi"):
            self.flush()
        self.quiet -= tag in ("script", "style", "title", "form")

    def handle_data(self, data):
        self.now += data * (not self.quiet)


def test_html_blocks_are_those_of_another_parser(spark, sf):
    from scenecut.llm.html_blocks import blocks

    pages = [r.html for r in spark.read.parquet(f"{sf}/pages.parquet").collect()]
    pages.append("<body><div id='x'>a &lt; b<b>c</b><p>d<br>e</p><form>no<p>no</p></form><ul><li>f <a href='q>r'>g</a></li></ul></div><p>5 &gt; 4</p></body>")
    for page in pages:
        p = Plain()
        p.feed(page)
        p.close()
        p.flush()
        assert [b.text for b in blocks(page)[0]] == p.found


def test_html_features_and_tree():
    from scenecut.llm import html_blocks as H

    found, around = H.blocks("<div><p>one two <a>three</a></p><section><p>four</p></section></div><p>five six</p>")
    assert [b.words for b in found] == [3, 1, 2] and [round(b.links, 3) for b in found] == [0.333, 0, 0]
    rows = H.features(found, around)
    assert rows[0][2:6] == (0, 0, 1, 0) and rows[1][2:6] == (3, pytest.approx(1 / 3), 2, 0) and rows[2][4:6] == (0, 0)
    assert rows[0][6] == pytest.approx(1 / 4) and rows[1][6] == 0 and rows[2][6] == pytest.approx(1 / 6)
    # the labelled blocks are fitted, and numbers decide: without names and elements most are still told apart
    labelled = H.labelled_rows()
    tree = H.grown(labelled)
    assert all((H._leaf(tree, r) >= 0.5) == r[-1] for r in labelled)
    assert tree[0] == H.FEATURES.index("links")


def test_html_keeps_what_belongs_to_an_article_and_is_linear():
    import time

    from scenecut.llm import html_blocks as H

    tree = H.grown(H.labelled_rows())
    page = '<div class="header-layout"><article><p>Some text here.</p><figure><figcaption>A caption</figcaption></figure><p>x <math><mi>y</mi></math> z</p></article></div>'
    assert H.main_text(page, tree) == "Some text here.\nA caption\nx y z"
    for piece in ('<a href="x ', "<div>", "<div class=a ", "</b><p>", "<p x='y>", "<!--", '<a b="c>', "<x"):
        start = time.time()
        H.main_text(piece * 40_000, tree)
        assert time.time() - start < 5, piece


def test_quality_posterior_is_that_of_a_plain_em(spark, sf):
    from scenecut.llm import quality_rules as R

    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    measured = docs.select("doc_id", R.measures().alias("m"))
    rows = measured.select("doc_id", *[v.alias(f"v{k}") for k, v in enumerate(R.votes(F.col("m")))]).collect()
    votes = {r.doc_id: list(r)[1:] for r in rows}
    n = len(votes)
    prior, rates = R.START.prior, [list(x) for x in R.START.rates]

    def chance(vs):
        good, bad = prior, 1 - prior
        for r, v in enumerate(vs):
            if v:
                good *= rates[r][0 if v < 0 else 2]
                bad *= rates[r][1 if v < 0 else 3]
        return good / (good + bad)

    for _ in range(60):
        p = {i: chance(vs) for i, vs in votes.items()}
        good = sum(p.values())
        new = []
        for r in range(R.RULES):
            one = []
            for j, (sign, side) in enumerate(((-1, 1), (-1, 0), (1, 1), (1, 0))):
                hits = sum((p[i] if side else 1 - p[i]) for i, vs in votes.items() if vs[r] == sign)
                one.append((hits + 0.1 * n * R.START.rates[r][j]) / ((good if side else n - good) + 0.1 * n))
            new.append([min(one[0], one[1]), one[1], max(one[2], one[3]), one[3]])
        prior, rates = (good + R.START.prior * n) / (2 * n), new
    got = {r.doc_id: r for r in R.judged(docs).collect()}
    for i, vs in votes.items():
        assert got[i].posterior == pytest.approx(chance(vs), abs=1e-6)
        assert got[i].kept == (not got[i].base_failed and got[i].posterior >= 0.5)


NAMES = ["s", "blocks", "whole", "rest", "last", "limit", "ends", "_copy", "_part", "size", "place", "target", "copies", "block", "source_size", "mix", "d", "m", "k", "_k", "_kept", "_null", "_text_key", "_keep", "none", "w", "n", "o", "shard", "part", "order", "node", "root", "bands", "copy", "sx", "bx", "dealt", "next", "picks"]


def test_no_column_name_clashes(spark):
    import corpus_pipeline as P

    rng = random.Random(1)
    texts = [" ".join(f"word{rng.randrange(400)}" for _ in range(rng.randint(30, 90))) for _ in range(12)]
    rows = [(k, t, f"s{k % 2}", *range(k, k + len(NAMES))) for k, t in enumerate([*texts, texts[0], None, ""])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, " + ", ".join(f"`{n}` long" for n in NAMES))
    known = {r[0]: tuple(r[3:]) for r in rows}
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, docs, "")
        assert out.columns == docs.columns, name
        got = out.collect()
        assert got and all(tuple(r)[3:] == known[r.doc_id] for r in got), name
    assert P.STAGES[-1][1](spark, docs, "").count() == len(rows)


def test_pipeline_stages_on_empty_tables_and_rows_of_one_id(spark):
    import corpus_pipeline as P

    none = spark.createDataFrame([], "doc_id long, text string, source string")
    for _, stage in P.STAGES:
        assert stage(spark, none, "").count() == 0
    rows = [(1, "first text of it", "a"), (1, "second text of it", "a"), (2, "another one", "a"), (None, "x", "a"), (None, "x", "a")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    kept = [sorted(map(str, P.near_dedup(spark, docs.repartition(n), "").collect())) for n in (1, 2, 5)]
    assert kept[0] == kept[1] == kept[2] and len(kept[0]) == 4


def test_digest_of_kept_words(spark):
    from scenecut.llm.phrases import substring_dedup

    texts, docs = passages_table(spark)
    gone = removed(texts)
    for r in substring_dedup(docs).collect():
        words = WORD.findall(texts[r.doc_id] or "")
        kept = " ".join(w for j, w in enumerate(words) if j not in set(gone[r.doc_id]))
        assert (r.n_words, r.kept_sha256) == (len(words), hashlib.sha256(kept.encode()).hexdigest())
