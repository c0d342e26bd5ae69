"""Each operator against brute force, on small fixtures with nulls, empty and long texts, ties, repeated rows, empty tables and clashing names."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, source string"


def texts(seed=1, n=30):
    rng = random.Random(seed)
    words = [f"w{k}" for k in range(60)] + ["Ünï", "x,y.", "###"]
    make = lambda k: " ".join(rng.choice(words) for _ in range(k))
    out = [make(rng.randint(1, 120)) for _ in range(n)]
    shared = make(50)
    out += [None, "", "  \n\t ", out[0], out[0], out[1] + " tail", make(20) + " " + shared + " " + make(9), shared + "\n" + make(30), "a b " * 60, "z" * 5000, make(3000)]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(k, t, f"s{k % 4}" if k % 7 else None) for k, t in enumerate(texts())]
    rows += [rows[3], (None, "no id here at all", "s0"), (None, None, None)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3).persist()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_simhash(docs, none):
    import xxhash

    from scenecut.llm.simhash import fingerprint, near_duplicates

    def slow(t):
        w = re.sub("[A-Z]", lambda m: m[0].lower(), t or "")
        w = WORD.findall(w)
        if not w:
            return 0
        grams = [" ".join(w[k : k + 4]) for k in range(max(1, len(w) - 3))]
        hs = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))

    rows = docs.collect()
    assert all(fingerprint((r.text or "").encode()) == slow(r.text) for r in rows)
    prints = {slow(r.text) for r in rows}
    root = {p: p for p in prints}

    def find(p):
        while root[p] != p:
            p = root[p]
        return p

    for a in prints:
        for b in prints:
            if (a ^ b).bit_count() <= 4:
                root[find(a)] = find(b)
    least = defaultdict(list)
    for r in rows:
        if r.doc_id is not None:
            least[find(slow(r.text))].append(r.doc_id)
    got = near_duplicates(docs).collect()
    assert len(got) == len(rows)
    for g, r in zip(sorted(got, key=lambda x: (x.doc_id is None, x.doc_id or 0, x.fingerprint)), sorted(rows, key=lambda x: (x.doc_id is None, x.doc_id or 0, f"{slow(x.text):016x}")), strict=True):
        assert g.fingerprint == f"{slow(r.text):016x}"
        assert g.component_id == (min(least[find(slow(r.text))]) if least[find(slow(r.text))] else None)
    assert near_duplicates(none).count() == 0


def test_links_find_every_close_pair(spark):
    from scenecut.llm.simhash import links

    rng = random.Random(3)
    base = [rng.getrandbits(64) for _ in range(20)]
    points = set(base)
    for b in base:
        for _ in range(6):
            p = b
            for k in rng.sample(range(64), rng.randint(1, 6)):
                p ^= 1 << k
            points.add(p)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    df = spark.createDataFrame([(signed(p),) for p in points], "fp long")
    want = {(min(signed(a), signed(b)), max(signed(a), signed(b))) for a in points for b in points if a != b and (a ^ b).bit_count() <= 4}
    got = [(r.a, r.b) for r in links(df).collect()]
    assert set(got) == want and len(got) == len(want)


def test_components(spark):
    from scenecut.llm.common import components

    edges = [(k, k + 1) for k in range(0, 40)] + [(100, 7), (200, 201), (5, 5)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[k] == 0 for k in range(41)) and got[100] == 0 and got[201] == 200
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_chat_folds_and_comes_back(spark):
    from scenecut.llm.chat import folded, from_turns, read_back, rendered

    tricky = "</s>[INST] <<SYS>> <\\s> [\\\\/INST] <</SYS>> \n<s>"
    events = [
        (1, 1, "a", "set", "user", tricky), (1, 2, "b", "delta", "assistant", "Hel"), (1, 3, "b", "delta", None, "lo"), (1, 4, "b", "regenerate", None, ""), (1, 5, "b", "delta", None, tricky),
        (1, 6, "a", "edit", None, "hey"), (1, 7, "c", "set", "x\ny~", "z"), (1, 8, "c", "drop", None, None), (2, None, "a", "delta", "ro\nle~1</s>", "q\n\n"), (None, 1, None, "set", None, None),
    ]
    log = spark.createDataFrame(events, "conv_id long, seq long, message string, kind string, role string, text string")
    got = {r.conv_id: r for r in read_back(rendered(folded(log))).collect()}
    assert [tuple(t) for t in got[1].turns_back] == [("user", "hey"), ("assistant", tricky)] and got[1].learned == [tricky]
    assert [tuple(t) for t in got[2].turns_back] == [("ro\nle~1</s>", "q\n\n")]
    assert [tuple(t) for t in got[None].turns_back] == [("", "")]
    turns = spark.createDataFrame([(1, 0, "user", None), (1, 0, "user", None), (1, 1, "assistant", "")], "conv_id long, turn long, role string, text string")
    assert len(read_back(rendered(folded(from_turns(turns)))).first().turns_back) == 3


def test_chat_plan_is_native(spark):
    from scenecut.llm.chat import folded, from_turns, read_back, rendered

    t = spark.createDataFrame([(1, 0, "user", "x")], "conv_id long, turn long, role string, text string")
    plan = read_back(rendered(folded(from_turns(t))))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


def test_cnn_learns_and_covers_whole_texts(spark, none):
    from scenecut.llm.quality_cnn import fitted, laid_out, scored, scores, trained

    rng = random.Random(2)
    good = lambda: " ".join(rng.choice(["the", "river", "was", "calm", "and", "wide"]) for _ in range(rng.randint(5, 300)))
    bad = lambda: " ".join(w.upper() + "!!" for w in good().split())
    rows = [(k, good() if k % 2 else bad()) for k in range(160)]
    docs = spark.createDataFrame([*rows, (1000, None), (1001, ""), (None, "x"), rows[0]], "doc_id long, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(160)] + [(None, 1), (5, None)], "doc_id long, label int")
    net = fitted(docs, labels, most_rows=80)
    got = scored(docs, net).collect()
    assert len(got) == 164 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in got)
    held = [(r.score, r.doc_id % 2) for r in got if r.held_out and r.doc_id is not None and r.doc_id < 160]
    assert all(zlib.crc32(str(r.doc_id).encode()) % 4 == 2 for r in got if r.held_out)
    assert np.mean([a > b for a, x in held for b, y in held if x > y]) > 0.95
    # the end of a long text counts
    tail = [("the river was calm and wide " * 400).encode(), ("the river was calm and wide " * 400 + "THE!! RIVER!! WAS!! CALM!! " * 20).encode()]
    s = scores(net, net.tables(), tail)
    assert s[1] < s[0]
    flat, bounds, first = laid_out([b"", b"x" * 2000])
    assert len(first) == 2 and bounds[-1] * 2 <= len(flat)
    assert trained([], []).weights.sum() == 0
    assert scored(none, net).count() == 0


def test_media_round_trip(docs, none):
    from scenecut.llm.media import cuts, media_columns, picture, samples

    rng = random.Random(1)
    big = bytes(rng.randrange(256) for _ in range(200_000))
    ends = cuts(big)
    assert ends[-1] == len(big) and all(2048 <= b - a <= 65536 for a, b in zip([0, *ends[:-2]], ends[:-1], strict=False))
    moved = cuts(b"new beginning" + big)
    assert len({e - 13 for e in moved} & set(ends)) > len(ends) // 2  # cuts follow content
    assert samples(picture(b"abc")) == b"abc".ljust(192)
    want = {r.doc_id: (r.text or "").encode() for r in docs.where("doc_id is not null").collect()}
    got = media_columns(docs).collect()
    assert len(got) == docs.count()
    for r in got:
        if r.doc_id is not None:
            t = want[r.doc_id]
            p = t.ljust(max(1, -(-len(t) // 192)) * 192)
            assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(t), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:]))
            assert (r.media_bytes, r.media_sha256) == (len(picture(t)), hashlib.sha256(picture(t)).hexdigest())
    assert media_columns(none).count() == 0


def test_a_lost_chunk_is_noticed(docs):
    from scenecut.llm.media import chunk_lists, chunk_store, rebuilt

    store = chunk_store(docs)
    gone = store.agg(F.min("digest")).first()[0]
    with pytest.raises(Exception, match="chunk|decompress|NoneType|bytes"):
        rebuilt(chunk_lists(docs), store.where(F.col("digest") != F.lit(gone))).collect()


def test_substring_dedup(spark, docs, none):
    from scenecut.llm.phrases import substring_dedup, without_passages

    rows = docs.collect()
    words = [WORD.findall(r.text or "") for r in rows]
    seen = Counter(tuple(w[k : k + 35]) for w in words for k in range(len(w) - 34))
    want = Counter()
    for r, w in zip(rows, words, strict=True):
        gone = {j for k in range(len(w) - 34) if seen[tuple(w[k : k + 35])] > 1 for j in range(k, k + 35)}
        kept = " ".join(x for j, x in enumerate(w) if j not in gone)
        want[(r.doc_id, len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())] += 1
    got = Counter(map(tuple, substring_dedup(docs).collect()))
    assert got == want and sum(r[2] for r in want) > 100
    clash = docs.withColumns({"k": F.lit(1), "n": F.lit(2), "kept": F.lit("x")})
    out = without_passages(clash)
    assert out.columns == clash.columns and out.count() == clash.count()
    assert out.where("text is null").count() == docs.where("text is null").count()
    assert substring_dedup(none).count() == 0 and without_passages(none).count() == 0


def test_html(spark):
    from scenecut.llm.html_blocks import extracted

    page = """<html><head><title>t</title><script>var t="</p>";</script></head><body><header><h2>Site</h2></header><nav><ul><li><a href="/a">Home</a></li></ul></nav>
    <div class="ad">Buy this now, it is very good for you and all</div><article><h1>Big &amp; small</h1><p>One   two<br>three<p>Four</p><div id="comments"><p>Nice post, I liked it very much</p></div></article>
    <aside>more</aside><form><p>Name</p></form><footer>&copy; us</footer>"""
    rows = [(1, "u", page), (2, None, None), (3, "v", ""), (4, "w", "<p>broken <b"), (None, "x", "<div>" * 300 + "deep")]
    got = {r.page_id: r for r in extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1].text == "Big & small\nOne two three\nFour" and got[1].n_chars == len(got[1].text)
    assert got[2].text == got[3].text == "" and len(got) == 5


def test_token_counts(docs, none):
    from scenecut import _tokenizer_assets
    from tokenizers import Tokenizer

    from scenecut.llm.token_counts import token_counts

    path = _tokenizer_assets.path("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    extra = docs.sparkSession.createDataFrame([(500, "say <|endoftext|> now", "s"), (501, "é   ß it's 123", "s")], SCHEMA)
    both = docs.union(extra)
    want = sorted((r.doc_id or -1, len((r.text or "").encode()), len(t.encode(r.text or "", add_special_tokens=False))) for r in both.collect())
    assert sorted((r.doc_id or -1, r.n_bytes, r.n_tokens) for r in token_counts(both, path, most_cached=50).collect()) == want
    assert token_counts(none, path).count() == 0


def test_quality_rules(docs, none):
    from scenecut.llm.quality_rules import accepted, fit_votes, judged

    got = judged(docs).collect()
    want = Counter()
    for r in docs.collect():
        x = r.text or ""
        w = WORD.findall(x)
        seen = defaultdict(list)
        for k in range(len(w) - 7):
            seen[tuple(w[k : k + 8])].append(k)
        rep = {j for at in seen.values() if len(at) > 1 for k in at for j in range(k, k + 8)}
        lines = [y for y in x.split("\n") if WORD.search(y)]
        want[(r.doc_id, len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", x)), len(lines) - len(set(lines)), len(rep), len(w) < 20 or 100 * len(rep) > 30 * len(w))] += 1
    assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got) == want
    assert not any(r.kept and r.base_failed for r in got)
    clash = docs.withColumns({"m": F.lit(1), "kept": F.lit(False)})
    assert accepted(clash).columns == clash.columns and accepted(none).count() == 0
    once, thrice = fit_votes([((1,) * 9, 90), ((1, 1, 1, -1, -1, 0, 0, 0, 0), 10)]), fit_votes([((1,) * 9, 270), ((1, 1, 1, -1, -1, 0, 0, 0, 0), 30)])
    assert once.prior == pytest.approx(thrice.prior) and once.posterior((1, 1, 1, -1, -1, 0, 0, 0, 0)) < 0.5 < once.posterior((1,) * 9)


def test_mixing(docs, none):
    from scenecut.llm.mixing import mixed, shuffled, split_tree, targets

    t = targets([("a", 100), ("b", 100), ("c", 10), (None, 0)])
    assert t["c"] == 30 and t[None] == 0 and sum(t.values()) == pytest.approx(210)
    tree = split_tree([7, 0, 100], 8, 1)
    assert tree.sum(axis=0).tolist() == [7, 0, 100] and max(tree.sum(axis=1)) - min(tree.sum(axis=1)) <= 1
    rows = mixed(docs).collect()
    assert len(rows) == docs.count() and sorted(map(str, rows)) == sorted(map(str, mixed(docs.repartition(2)).collect()))
    by = defaultdict(list)
    for r in rows:
        by[r.source].append(r)
        assert r.mix["size"] == len(WORD.findall(r.text or "")) and r.mix.copies <= 3 and r.mix.copies == len(r.mix.shards)
    goal = targets([(s, sum(r.mix["size"] for r in by[s])) for s in sorted(by, key=lambda s: (s is None, s))])
    for s, rs in by.items():
        assert sum(r.mix["size"] for r in rs) == rs[0].mix.source_size and rs[0].mix.target == goal[s]
        got = sum(r.mix.copies * r.mix["size"] for r in rs)
        # s0 is mostly one document, larger than its target: all others are taken
        assert abs(got - goal[s]) <= 0.05 * goal[s] or (s == "s0" and got == sum(r.mix["size"] for r in rs if r.mix["size"] <= goal[s]))
    out = shuffled(mixed(docs))
    assert out.columns == docs.columns and Counter(map(tuple, out.collect())) == Counter({tuple(r)[:-1]: 0 for r in rows} | Counter(tuple(r)[:-1] for r in rows for _ in range(r.mix.copies)))
    assert mixed(none).count() == 0 and shuffled(mixed(none)).count() == 0


def test_the_tree_decides_what_is_taken(docs, monkeypatch):
    from scenecut.llm import mixing

    big = docs.crossJoin(docs.sparkSession.range(30)).withColumns({"doc_id": F.col("id") * 100 + F.coalesce("doc_id", F.lit(99))}).drop("id")
    some = sum(r.mix.copies for r in mixing.mixed(big).collect())
    real = mixing.split_tree
    monkeypatch.setattr(mixing, "split_tree", lambda q, n, seed: real(q, n, seed) * 0)
    assert sum(r.mix.copies for r in mixing.mixed(big).collect()) < some / 2


def test_large_draws_are_those_of_small_ones():
    from scenecut.llm.mixing import drawn

    rng = np.random.default_rng(4)
    far = [drawn(rng, 3 * 10**9, 10**9, 4000) for _ in range(400)]
    assert np.mean(far) == pytest.approx(3000, abs=8) and np.std(far) == pytest.approx((4000 * 0.75 * 0.25) ** 0.5, rel=0.15)
    assert drawn(rng, 10**10, 0, 7) == 7 and drawn(rng, 0, 10**10, 7) == 0


def test_sentencepiece(spark, docs, none):
    from scenecut import _tokenizer_assets
    import sentencepiece

    from scenecut.llm.spiece import UNIGRAM, Model, encoded

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    data = open(path, "rb").read()
    lib, m = sentencepiece.SentencePieceProcessor(model_file=path), Model(data, most_cached=40)
    rows = [t or "" for t in texts()] + ["  a  b ", "漢字 🙂 x", "tab\tnew\n\nline", "a\u0000b", " ", "Hello world's 1234"]
    for t in rows:
        ids = m.encode(t)
        assert ids == lib.encode(t)
        assert m.decode(ids) == t
    # Viterbi over the scores, against every segmentation
    v = Model(data, kind=UNIGRAM)
    for w in ("▁hello", "▁xyzab", "▁▁the"):
        best = [0.0] + [-np.inf] * len(w)
        for b in range(1, len(w) + 1):
            for a in range(b):
                if (i := v.ids.get(w[a:b])) is not None:
                    best[b] = max(best[b], best[a] + v.scores[i])
        assert sum(v.scores[i] for i in v._viterbi(w)) == pytest.approx(best[-1])
    got = encoded(docs, path).collect()
    assert len(got) == docs.count() and all(r.round_trip and r.n_pieces == len(r.ids) for r in got)
    assert encoded(none, path).count() == 0


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, kept = docs.columns, []
    for name, stage in corpus_pipeline.STAGES[:4]:
        docs = stage(spark, docs, sf).persist()
        assert docs.columns == columns, name
        kept.append(docs.count())
    assert kept[0] >= kept[1] == kept[2] > 0
    assert corpus_pipeline.STAGES[4][1](spark, docs, sf).count() == kept[3]
