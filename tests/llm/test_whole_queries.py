"""Whole queries: the classifiers on held-out rows, the pipeline stage by stage against
brute force, and every operator on nulls, repeated rows, empty tables and clashing columns."""

import hashlib
import zlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pytest

import corpus_pipeline
from graphpush.llm import decontaminate, embeddings, extract, jaccard, language, mixing, quality, registry, repeats, tokens, toxicity

SF = "/root/testdata/sf0.01"
SMALL = "/root/testdata/sf0.001"
#: Names that the operators use for columns of their own, now or once.
NAMES = ["__s", "__e", "__d", "__k", "__x", "__key", "__u", "__n", "key", "h", "u", "v", "n", "node", "component", "row", "of", "known", "cdf", "rate", "score", "words", "start", "end", "part", "id", "hash", "pos", "item_id", "component_id", "contaminated"]
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def auc(score, label):
    rank = pd.Series(score).rank().to_numpy()
    pos = np.asarray(label) == 1
    return (rank[pos].sum() - pos.sum() * (pos.sum() + 1) / 2) / (pos.sum() * (~pos).sum())


def fold(i, parts):
    return zlib.crc32(str(i).encode()) % parts


@pytest.mark.parametrize(("name", "label", "at", "least"), [("op4_quality", "quality", 0.5, 0.95), ("op10_toxicity", "toxic", 0.7, 0.8)])
def test_scores_of_held_out_rows(spark, name, label, at, least):
    got = registry.QUERIES[name](spark, SF).toPandas()
    docs = pd.read_parquet(f"{SF}/documents.parquet")
    assert sorted(got.doc_id) == sorted(docs.doc_id)
    assert got.score.between(0, 1).all()
    assert (got.predicted == (got.score >= at)).all()
    assert (got.held_out == [fold(i, 3) == 1 for i in got.doc_id]).all()
    known = got.merge(pd.read_parquet(f"{SF}/labels.parquet"), on="doc_id")
    known = known[known.held_out & known[label].notna()]
    assert auc(known.score.to_numpy(), known[label].to_numpy()) >= least


@pytest.mark.parametrize(("fit", "score", "label"), [(quality.train, quality.score, "quality"), (toxicity.train, toxicity.score, "toxic")])
def test_held_out_labels_are_not_read(spark, fit, score, label):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    other = labels.selectExpr("doc_id", f"CASE WHEN crc32(CAST(CAST(doc_id AS STRING) AS BINARY)) % 3 = 1 THEN 1 - {label} ELSE {label} END AS {label}")
    one = dict(score(docs, fit(docs, labels)).collect())
    assert one == dict(score(docs, fit(docs, other)).collect())


def test_languages_of_held_out_rows(spark):
    got = language.op9_language(spark, SF).toPandas()
    docs = pd.read_parquet(f"{SF}/documents.parquet")
    assert sorted(got.doc_id) == sorted(docs.doc_id)
    assert (got.held_out == [fold(i, 4) == 2 for i in got.doc_id]).all()
    both = got.merge(docs, on="doc_id")
    none = both.text.isna() | ~both.text.fillna("").map(lambda t: any(c.isalpha() for c in t))
    assert (both.lang_pred[none] == "und").all() and (both.score[none] == 0).all()
    rest = both[~none & both.held_out & both.lang.notna()]
    assert (rest.lang_pred == rest.lang).mean() >= 0.97


# The pipeline, each stage judged on its own input.


def shingles(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def one_of_each(rows):
    sets = {i: shingles(t) for i, t in rows}
    low = {i: i for i in sets}

    def find(i):
        while low[i] != i:
            i = low[i]
        return i

    ids = sorted(sets)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                p, q = sorted((find(a), find(b)))
                low[q] = p
    return {i: t for i, t in rows if find(i) == i}


def cut(rows):
    first = {}
    data = {i: (t or "").encode() for i, t in rows}
    for i in sorted(data):
        for p in range(len(data[i]) - 49):
            first.setdefault(data[i][p : p + 50], i)
    out = {}
    for i, t in rows:
        d = data[i]
        gone = np.zeros(len(d), bool)
        for p in range(len(d) - 49):
            if first[d[p : p + 50]] < i:
                gone[p : p + 50] = True
        out[i] = None if t is None else bytes(np.frombuffer(d, np.uint8)[~gone]).decode(errors="ignore")
    return out


def plain_words(text):
    import re

    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


def leaks(text, items):
    w = plain_words(text)
    return any(w[i : i + len(x)] == x for x in items for i in range(len(w) - len(x) + 1))


def copies(rows):
    """How often each (doc_id, text) stands in the mixture."""
    n = Counter(s for _, _, s in rows)
    weight = {s: round(np.sqrt(c) * 1000) for s, c in n.items()}
    out = {}
    for i, t, s in rows:
        rate = len(rows) * weight[s] / sum(weight.values()) / n[s]
        known = str(i) if i is not None else hashlib.md5((t or "").encode()).hexdigest()
        u = int(hashlib.md5(f"17|{known}".encode()).hexdigest()[:13], 16) / 2**52
        p = c = np.exp(-rate)
        k = 0
        while c <= u and k < 200:
            k += 1
            p *= rate / k
            c += p
        out[i] = k
    return {i: k for i, k in out.items() if k}


def test_pipeline_against_brute_force(spark, tmp_path):
    sf = SMALL
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    frames = [docs]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, frames[-1], sf)
        out.write.parquet(f"{tmp_path}/{name}")
        frames.append(spark.read.parquet(f"{tmp_path}/{name}"))
    assert [f.columns for f in frames[1:-1]] == [docs.columns] * 4
    rows = [[(r.doc_id, r.text) for r in f.collect()] for f in frames]
    scores = dict(toxicity.score(docs, toxicity.train(docs, spark.read.parquet(f"{sf}/labels.parquet"))).collect())
    assert sorted(i for i, _ in rows[1]) == sorted(i for i, _ in rows[0] if scores[i] < 0.7)
    assert dict(rows[2]) == one_of_each(rows[1])
    assert len(rows[2]) < len(rows[1])
    assert dict(rows[3]) == cut(rows[2])
    bench = [plain_words(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    items = [w[i : i + 10] for w in bench for i in range(len(w) - 9)] + [w for w in bench if 0 < len(w) < 10]
    starts = defaultdict(list)
    for x in items:
        starts[x[0]].append(x)
    clean = {i: t for i, t in rows[3] if not leaks(t, [x for f in set(plain_words(t)) for x in starts.get(f, [])])}
    assert dict(rows[4]) == clean
    assert Counter(i for i, _ in rows[5]) == copies([(r.doc_id, r.text, r.source) for r in frames[4].collect()])
    assert sorted(map(tuple, corpus_pipeline.run(spark, sf).collect()), key=str) == sorted(map(tuple, frames[5].collect()), key=str)


# Odd tables.


ODD = [(None, None), (None, "a b c d e f"), (None, ""), (1, None), (2, ""), (3, " \t\n "), (4, "a b c d e f"), (4, "a b c d e f"), (5, "a b c d e f"), (6, "word " * 400), (7, "12 34 !!"), (8, "ein " * 3 + "é中\U0001f600 " * 30), (8, "another text under the same id")]


def odd(spark, clash=False, rows=ODD):
    df = spark.createDataFrame([(i, t, "en" if k % 2 else None, None if k % 3 else "s", None) for k, (i, t) in enumerate(rows)], DOCS)
    return df.selectExpr("*", *[f"'{c}' AS `{c}`" for c in NAMES], "1 AS `a.b c`") if clash else df


def labelled(spark, rows=True):
    return spark.createDataFrame([(2, 1, 0), (4, 0, 1), (6, None, None), (None, 1, 1), (5, 1, 0), (5, 1, 0)] if rows else [], "doc_id long, quality int, toxic int")


def bench(spark, rows=True):
    return spark.createDataFrame([("x", "A b c"), (None, "word " * 10), ("y", None), ("z", "")] if rows else [], "item_id string, text string")


FILTERS = {
    "toxicity": lambda s, d, full: toxicity.keep_clean(d, toxicity.train(d, labelled(s, full))),
    "jaccard": lambda s, d, full: jaccard.keep_one(d),
    "repeats": lambda s, d, full: repeats.remove(d),
    "decontaminate": lambda s, d, full: decontaminate.remove_documents(d, bench(s, full)),
    "mix": lambda s, d, full: mixing.mix(d),
}
REPORTS = {
    "op2": lambda s, d, full: jaccard.join(d),
    "op3": lambda s, d, full: repeats.report(d),
    "op4": lambda s, d, full: quality.score(d, quality.train(d, labelled(s, full))),
    "op6": lambda s, d, full: tokens.token_counts(d),
    "op8": lambda s, d, full: decontaminate.report(d, bench(s, full)),
    "op9": lambda s, d, full: language.identify(d, language.train(d)),
    "op10": lambda s, d, full: toxicity.score(d, toxicity.train(d, labelled(s, full))),
}


@pytest.mark.parametrize("name", FILTERS)
def test_filters_on_odd_tables(spark, name):
    run = FILTERS[name]
    plain, clash = odd(spark), odd(spark, clash=True)
    got = run(spark, plain, True)
    more = run(spark, clash, True)
    extra = ["copy_no", "order_key"] if name == "mix" else []
    assert got.columns == plain.columns + extra
    assert more.columns == clash.columns + extra
    key = ["doc_id", "text"]
    assert sorted(map(str, got.select(key).collect())) == sorted(map(str, more.select(key).collect()))
    if name not in ("mix", "toxicity"):  # a mixture repeats rows, and seven labels teach little
        ids = Counter(r.doc_id for r in got.collect())
        assert ids[None] >= 2 and ids[3] == 1 and ids[7] == 1 and ids[1] == 1
    for full in (True, False):
        assert run(spark, odd(spark, clash=True, rows=[]), full).count() == 0


@pytest.mark.parametrize("name", REPORTS)
def test_reports_on_odd_tables(spark, name):
    run = REPORTS[name]
    got = [tuple(r) for r in run(spark, odd(spark), True).collect()]
    assert Counter(r[0] for r in got) == Counter(i for i, _ in ODD)
    assert sorted(map(str, got)) == sorted(map(str, map(tuple, run(spark, odd(spark, clash=True), True).collect())))
    assert len(run(spark, odd(spark), False).collect()) == len(ODD)
    assert run(spark, odd(spark, rows=[]), True).count() == 0
