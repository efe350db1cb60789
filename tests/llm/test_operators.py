import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphpush.llm import decontaminate, embeddings, extract, jaccard, language, mixing, quality, repeats, tokens, toxicity
from graphpush.llm.common import components
from graphpush.llm.suffixes import BlindTrie, suffix_array

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", None if i % 3 else "s", 0) for i, t in enumerate(texts)], SCHEMA)


def texts(n=60, seed=3):
    r = random.Random(seed)
    words = ["".join(r.choice("abcdeé") for _ in range(r.randint(1, 6))) for _ in range(60)]
    out = [None, "", "   ", "one", "one", "x " * 3000]
    while len(out) < n:
        t = [r.choice(words) for _ in range(r.randint(1, 60))]
        out.append(" ".join(t))
        if r.random() < 0.5:
            t[r.randrange(len(t))] = "zz"
            out.append(" ".join(t) + (" TAIL" if r.random() < 0.3 else ""))
        if r.random() < 0.2:
            out.append(out[-1])
    return out


def brute_components(ids, linked):
    comp = {i: i for i in ids}
    changed = True
    while changed:
        changed = False
        for a, b in linked:
            m = min(comp[a], comp[b])
            if comp[a] != m or comp[b] != m:
                comp[a] = comp[b] = m
                changed = True
    return comp


@pytest.mark.parametrize("crowd", [32, 3])
def test_jaccard_against_all_pairs(spark, monkeypatch, crowd):
    monkeypatch.setattr(jaccard, "CROWD", crowd)
    ts = texts()

    def shingles(t):
        w = (t or "").encode().lower().split()
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())

    sets = [shingles(t) for t in ts]
    linked = [(a, b) for a in range(len(ts)) for b in range(a) if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
    want = brute_components(range(len(ts)), linked)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.join(docs(spark, ts)).collect()}
    assert got == {i: (len(sets[i]), want[i]) for i in want}
    assert jaccard.join(docs(spark, []), 5).count() == 0


@pytest.mark.parametrize(("piece", "anchors"), [(1 << 20, 4_000_000), (150, 20)])
def test_repeats_against_all_windows(spark, monkeypatch, piece, anchors):
    monkeypatch.setattr(repeats, "PIECE", piece)
    monkeypatch.setattr(repeats, "GROUP_ANCHORS", anchors)
    monkeypatch.setattr(repeats, "GROUP_BYTES", 200 * anchors)
    r = random.Random(5)
    passage = "".join(r.choice("abc é") for _ in range(90))
    ts = [None, "", "short", passage, "x" + passage[:70] + "y" * 60, passage + "tail", "y" * 200] + [t for t in texts(20) if t]
    data = [(t or "").encode() for t in ts]
    seen, want = {}, {}
    for i, b in enumerate(data):
        gone = np.zeros(len(b), bool)
        for p in range(len(b) - 49):
            if b[p : p + 50] in seen:
                gone[p : p + 50] = True
        for p in range(len(b) - 49):
            seen.setdefault(b[p : p + 50], i)
        kept = bytes(x for x, g in zip(b, gone) if not g)
        edges = np.flatnonzero(np.diff(np.r_[False, gone, False]))
        want[i] = (len(b), int(gone.sum()), len(edges) // 2, hashlib.sha256(kept).hexdigest())
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.report(docs(spark, ts)).collect()}
    assert got == want
    assert repeats.remove(docs(spark, ts)).columns == docs(spark, []).columns
    assert repeats.report(docs(spark, [])).count() == 0


def test_suffix_sorting():
    r = random.Random(1)
    for _ in range(30):
        b = bytes(r.choice(b"ab\x00") for _ in range(r.randint(0, 300)))
        assert suffix_array(b).tolist() == sorted(range(len(b)), key=lambda i: b[i:])
    t, keys = BlindTrie(), [bytes(r.choice(b"ab") for _ in range(6)) for _ in range(80)]
    for i, k in enumerate(keys):
        t.add(k, i)
    assert [keys[g[0]] for g in t.walk()] == sorted(set(keys))


def test_components_both_ways(spark):
    r = random.Random(2)
    e = [(r.randint(0, 99), r.randint(0, 99)) for _ in range(70)] + [(200 + i, 201 + i) for i in range(40)]
    df = spark.createDataFrame(e, "a long, b long")
    want = brute_components({x for p in e for x in p}, e)
    for few in (0, 1_000_000):
        assert {r.node: r.component for r in components(df, "a", "b", few=few).collect()} == {k: v for k, v in want.items() if k != v}


def test_decontaminate_edges(spark):
    items = spark.createDataFrame([(1, "Alpha beta, gamma"), (2, None), (3, "..."), (10, " ".join(f"w{i}" for i in range(12)))], "item_id long, text string")
    d = docs(spark, [None, "", "x alpha BETA-gamma y", " ".join(f"w{i}" for i in range(1, 12)), "w1 w2 w3"])
    got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.contaminated) for r in decontaminate.report(d, items).collect()}
    assert got == {0: (0, 0, 0, False), 1: (0, 0, 0, False), 2: (5, 3, 1, True), 3: (11, 11, 1, True), 4: (3, 0, 0, False)}
    assert {r.doc_id for r in decontaminate.remove_documents(d, items).collect()} == {0, 1, 4}
    assert {r.doc_id: r.text for r in decontaminate.remove_spans(d, items).collect()}[2] == "x y"
    assert decontaminate.report(d, items.limit(0)).where("contaminated").count() == 0


@pytest.mark.parametrize("most", [0, 96 << 20])
def test_decontaminate_against_all_windows(spark, monkeypatch, most):
    """Items of several lengths, hits that overlap, repeated rows and null ids; with and without broadcasts."""
    monkeypatch.setattr(decontaminate, "BROADCAST_BYTES", most)
    monkeypatch.setattr(decontaminate, "BROADCAST_IDS", most)
    r = random.Random(11)
    word = [f"v{i}" for i in range(40)]
    items = [(str(i), " ".join(r.choice(word) for _ in range(r.choice([1, 2, 3, 4, 12, 15])))) for i in range(30)] + [("x", None), ("y", "--"), ("30", "v1 v2"), ("31", "v1 v2")]
    rows = []
    for i in range(60):
        t = [r.choice(word) for _ in range(r.randint(0, 60))]
        if r.random() < 0.6:
            t[r.randint(0, len(t)) :] = r.choice(items[:30])[1].split()
        rows.append((i if i % 9 else None, " ".join(t)))
    rows += rows[:5]
    want = []
    for d, t in rows:
        ws, hit, named = t.split(), set(), set()
        for name, text in items:
            w = (text or "").replace("-", "").split()
            m = min(len(w), 10)
            for a in range(len(w) - m + 1) if m else ():
                for b in range(len(ws) - m + 1):
                    if ws[b : b + m] == w[a : a + m]:
                        hit |= set(range(b, b + m))
                        named.add(name)
        digest = hashlib.sha256(",".join(sorted(named)).encode()).hexdigest()
        want.append((d or -1, len(ws), len(hit), len(named), digest, bool(hit)))
    d = spark.createDataFrame(rows, "doc_id long, text string")
    got = decontaminate.report(d, spark.createDataFrame(items, "item_id string, text string")).collect()
    assert sorted((x.doc_id if x.doc_id is not None else -1, *x[1:]) for x in got) == sorted((-1 if d is None else d, *x) for (d, _), x in zip(rows, [w[1:] for w in want], strict=True))


def test_token_counts_match_the_library(spark):
    from graphpush import _tokenizer_assets
    from tokenizers import Tokenizer

    t, c = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), tokens.PrefixCounter()

    def library(x):
        return len(t.encode(x, add_special_tokens=False).ids)

    r = random.Random(7)
    odd = ["".join(r.choice(" \n'stl<|>9é!") for _ in range(200)), "".join(r.choice(["<|endoftext|>", "  ", "a", "'re"]) for _ in range(30))]
    for x in [*[t for t in texts() if t], *odd, "a  b\n\n c ", "<|endoftext|>x", "don't 'll", "🙂🙂", "a" * 2000, "!!  <|endoftext|> \n<|endoftext|>"]:
        counts = c.prefixes(x)
        assert c.count(x) == counts[-1] == library(x)
        for i in range(0, min(len(x), 200)):
            assert counts[i] == library(x[:i])
        fits = [i for i in range(len(x) + 1) if counts[i] <= 5]
        assert c.fit(counts, 5) == fits[-1]
    rows = tokens.truncate(docs(spark, [None, "", "a" * 3000, "one two three"]), 2).orderBy("doc_id").collect()
    assert [r.text for r in rows[:2]] == [None, ""] and rows[3].text == "one two" and 0 < len(rows[2].text) < 3000 and rows[2].n_tokens == 2
    table = {r.doc_id: r.counts for r in tokens.prefix_table(docs(spark, [None, "one two"])).collect()}
    assert table == {0: [0], 1: [library("one two"[:i]) for i in range(8)]}
    got = tokens.token_counts(docs(spark, [None, "", "one two"])).orderBy("doc_id").collect()
    assert [(r.n_bytes, r.n_tokens) for r in got[:2]] == [(0, 0), (0, 0)]


def test_extract_rules():
    page = '<html><head><title>T</title></head><body><nav><a href="/">Home</a></nav><div class="cookie-notice">We use the cookies of the site to make it the best for you and all of us</div><article><h1>Title here</h1><p>It is the story of a man &amp; a dog that was told to us by the sea, and it is long enough.</p><p>Short.<script>var a="<p>";</script></p></article><div id="comments">Great article of the day, and it is the best that I have seen in my life so far, truly</div><footer>&copy; x</footer></body></html>'
    assert extract.main_text(page) == "Title here It is the story of a man & a dog that was told to us by the sea, and it is long enough. Short."
    assert extract.main_text(None) == extract.main_text("") == ""
    assert extract.main_text("<p>unclosed <b>text of the page that is here for all") == "unclosed text of the page that is here for all"


def test_embeddings_against_all_pairs(spark):
    r = np.random.default_rng(0)
    x = r.standard_normal((40, 8))
    x[10:20] = x[:10] + 0.1 * r.standard_normal((10, 8))
    x[20] = x[21]
    rows = [(i, [float(v) for v in x[i]], i % 2) for i in range(40)] + [(40, None, 0), (41, [0.0] * 8, 0), (42, [float("nan")] * 8, 1), (43, [1.0] * 8, None)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    y = x.astype(np.float32).astype(float)
    c = (y @ y.T) / np.outer(np.linalg.norm(y, axis=1), np.linalg.norm(y, axis=1))
    linked = [(a, b) for a in range(40) for b in range(a) if a % 2 == b % 2 and c[a, b] >= 0.93]
    comp = brute_components(range(44), linked)
    got = {r.vec_id: (r.n_links, r.component_id) for r in embeddings.near_duplicates(df).collect()}
    assert got == {i: (sum(i in p for p in linked), comp[i]) for i in range(44)}


@pytest.mark.parametrize("block", [2048, 16])
def test_embeddings_in_clusters(spark, monkeypatch, block):
    """More clusters than sampled labels have pivots, blocks smaller than cells; far fewer pairs than all."""
    monkeypatch.setattr(embeddings, "BLOCK", block)
    r = np.random.default_rng(4)
    at = r.standard_normal((60, 24))
    x = (at[r.integers(0, 60, 900)] + 0.12 * r.standard_normal((900, 24))).astype(np.float32)
    y = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    linked = np.argwhere(np.triu(y @ y.T >= 0.93, 1))
    df = spark.createDataFrame([(i, [float(v) for v in x[i]], 1) for i in range(900)], "vec_id long, embedding array<float>, label int")
    comp = brute_components(range(900), [tuple(p) for p in linked.tolist()])
    count = np.bincount(linked.ravel(), minlength=900)
    got = {g.vec_id: (g.n_links, g.component_id) for g in embeddings.near_duplicates(df).collect()}
    assert got == {i: (count[i], comp[i]) for i in range(900)}
    w = embeddings.work(df).first()
    assert w.pivots > 8 and w.pairs < 0.3 * 900 * 900
    # Vectors without clusters are not replicated.
    z = r.standard_normal((300, 24))
    flat = spark.createDataFrame([(i, [float(v) for v in z[i]], None if i % 50 == 0 else 1) for i in range(300)], "vec_id long, embedding array<float>, label int")
    w = embeddings.work(flat).first()
    assert w.classes == 294 and w.replicas <= 2 * w.classes
    assert embeddings.near_duplicates(flat.limit(0)).count() == 0


def test_mixing_means(spark):
    d = spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"), F.when(F.col("id") % 10 == 0, "b").otherwise("a").alias("source"))
    out = mixing.mix(d, {"a": 0.5, "b": 0.5})
    n = {r.source: r["count"] for r in out.groupBy("source").count().collect()}
    assert 1350 < n["a"] < 1650 and 1350 < n["b"] < 1650
    assert mixing.mix(d.limit(0)).count() == 0


def test_mixing_reaches_targets_beyond_one_draw(spark):
    d = spark.range(2000).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"), F.when(F.col("id") % 100 == 0, "a").otherwise("b").alias("source"))
    n = {r.source: r["count"] for r in mixing.mix(d, {"a": 0.9, "b": 0.1}).groupBy("source").count().collect()}
    assert 1600 < n["a"] < 2000 and 130 < n["b"] < 270  # rates 90 and 0.1
    few = d.where("doc_id = 0 OR source = 'b'")
    n = {r.source: r["count"] for r in mixing.mix(few, {"a": 0.9, "b": 0.1}).groupBy("source").count().collect()}
    assert abs(n["a"] - 0.9 * 1981) < 6 * (0.9 * 1981) ** 0.5  # one document at a rate where exp(-rate) is 0
    assert n["a"] <= mixing.poisson_bound(0.9 * 1981)


def test_mixing_draws_null_ids_by_text(spark):
    d = spark.range(1000).select(F.lit(None).cast("long").alias("doc_id"), F.concat(F.lit("t"), "id").alias("text"), F.lit("a").alias("source"))
    out = mixing.mix(d, size=0.5).collect()
    assert 350 < len(out) < 650 and len({r.order_key for r in out}) == len(out)


def test_classifiers_on_small_rows(spark):
    r = random.Random(4)
    good = [" ".join(r.choice(["der", "und", "haus", "the", "tree"]) for _ in range(30)) for _ in range(80)]
    bad = [" ".join(r.choice(["%%% der", "haus &&&", "idiot", "tree ###"]) for _ in range(30)) for _ in range(40)]
    vote = quality.NeighbourVote().fit(good + bad, [1] * 80 + [0] * 40)
    assert (vote.score(good[:10]) > 0.5).all() and (vote.score(bad[:10]) < 0.5).all() and len(vote.score(["", None])) == 2
    tox = toxicity.ConvModel().fit(good + bad, [0] * 80 + [1] * 40, ["de"] * 120)
    w = toxicity.Words()
    assert (tox.score(bad[:10], w) >= 0.7).all() and (tox.score(good[:10], w) < 0.7).all() and (tox.score(["", None], w) < 0.7).all()
    d = spark.createDataFrame([(i, t, "de" if i % 2 else "en") for i, t in enumerate(["the tree is here now", "der baum ist da und"] * 20)], "doc_id long, text string, lang string")
    m = language.LanguageModel().fit(d)
    assert m.predict(["the tree", "12 !", None])[0][1:] == ["und", "und"]


def test_toxicity_learns_from_every_labelled_row(spark, monkeypatch):
    """Each labelled row has a word of its own; the last sign of a long text counts, and the shards' order does not."""
    n = 5200
    words = "tree house river stone cloud".split()
    texts = [f"{words[i % 5]} own{i} {words[i % 3]}" for i in range(n)]
    ids = [i for i in range(3 * n) if zlib.crc32(str(i).encode()) % 3 != 1][:n]
    texts[7] = "tree " * 9000 + "last own7"
    d = spark.createDataFrame([(k, t, "en") for k, t in zip(ids, texts, strict=True)], "doc_id long, text string, lang string")
    lab = spark.createDataFrame([(k, int(i % 7 == 0)) for i, k in enumerate(ids)], "doc_id long, toxic int")
    monkeypatch.setattr(toxicity, "SHARD_ROWS", 1500)
    seen = []
    kept_scores, word_counts = toxicity._kept_scores, toxicity._word_counts

    def scores(rows, model):
        seen.append(rows.count())
        return kept_scores(rows, model)

    def counts(packed, model):
        out = word_counts(packed, model)
        seen.extend([packed.count(), out])
        return out

    monkeypatch.setattr(toxicity, "_kept_scores", scores)
    monkeypatch.setattr(toxicity, "_word_counts", counts)
    model = toxicity.train(d, lab)
    kept, shards, by_lang = seen
    assert shards == 3 and n / 8 < kept < n / 5
    assert sum(int(c[1:].sum()) for c in by_lang.values()) >= 3 * (n - kept) - 3
    start = toxicity.ConvModel()
    start.start()
    changed = (model.table != start.table).any(axis=1)
    # Words of texts that no shard has are unchanged, those of nearly all others (a word may never be a maximum) are not.
    own = toxicity.Words().rows([" ".join(f"own{i}" for i in range(n))])[0][:n]
    assert changed[own].mean() > 0.5
    again = toxicity.train(d.orderBy(F.desc("doc_id")).repartition(3), lab)
    assert np.array_equal(model.table, again.table) and model.shift == again.shift


def test_words_of_equal_polynomials_differ():
    """Two words of 1,024 characters on which polynomials modulo 2^64 agree whatever the base."""
    a = "".join("ab"[bin(i).count("1") % 2] for i in range(1024))
    x, y = jaccard.Shingler().sets([a, a.translate(str.maketrans("ab", "ba"))])
    assert x.tolist() != y.tolist()


def test_texts_in_parts_give_the_same(monkeypatch):
    """Readers that cut long texts agree with themselves at a part size that cuts nothing."""
    r = random.Random(8)
    long = " ".join("".join(r.choice("abcdé%") for _ in range(r.randint(1, 9))) for _ in range(3000)) + " " + "x" * 2000 + " the end"
    ts = [long, None, "", "short text", long[:700]]
    with monkeypatch.context() as m:
        whole = jaccard.Shingler().sets(ts)
        m.setattr(jaccard, "PIECE", 500)
        assert all(np.array_equal(x, y) for x, y in zip(whole, jaccard.Shingler().sets(ts), strict=True))
    with monkeypatch.context() as m:
        whole = quality.term_counts(ts)
        m.setattr(quality, "PIECE", 500)
        assert np.array_equal(whole, quality.term_counts(ts))
    labels = [i % 2 for i in range(60)]
    tox = toxicity.ConvModel().fit(["good tree %s" % i if y else "bad idiot %s" % i for i, y in enumerate(labels)], labels, ["en"] * 60, epochs=2)
    with monkeypatch.context() as m:
        whole = tox.score(ts, toxicity.Words())
        m.setattr(toxicity, "PIECE", 900)
        m.setattr(tox, "shift", dict.fromkeys(tox.shift, tox.shift[-1]))
        assert np.allclose(whole, tox.score(ts, toxicity.Words()), atol=1e-5)


def test_long_texts_stay_within_memory():
    """20 MB texts, with words and without, in far less than 45 bytes a text byte."""
    import tracemalloc

    words = " ".join(f"w{i % 50021}" for i in range(3_000_000))
    m = language.LanguageModel()
    m.names, m.prior = ["a", "b"], np.zeros(2)
    m.logp = {k: np.zeros((1 << m.bits, 2)) for k in m.orders}
    for text in (words, "x" * 20_000_000):
        for run in (jaccard.Shingler().sets, quality.term_counts, m.scores):
            tracemalloc.start()
            run([text])
            peak = tracemalloc.get_traced_memory()[1]
            tracemalloc.stop()
            assert peak < 16 * len(text) + 200_000_000, run


def test_mixing_replaces_clashing_columns(spark):
    d = spark.createDataFrame([(1, "t", "a", "x", "y", 3, 4)], "doc_id long, text string, source string, copy_no string, Order_Key string, u int, known int")
    out = mixing.mix(d, size=3.0)
    assert out.columns == ["doc_id", "text", "source", "u", "known", "copy_no", "order_key"]
    assert all(r.u == 3 and r.known == 4 for r in out.collect())
