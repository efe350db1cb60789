"""Toxicity by a convolutional text classifier trained in numpy.

A word's vector is the sum of two rows of a hashed embedding table, one for the
word and one for its beginning. Filters of several widths slide over the word
vectors of the whole text, each is max-pooled, and a logistic unit scores the
pooled values. Training (Adagrad, balanced batches) goes through every labelled
row, dealt to shards: in a round each shard trains a copy of the model on all of
its rows, and the copies are averaged, a table row by how often each copy changed
it. A sixth of the labelled rows is kept from training; on all of it a threshold is chosen
for each language, and the score is shifted so that every threshold lies at 0.7;
the language of a text is guessed from the same hashed words, never read from a column.

Defined results: a null or empty text, or one without words, gets 0, as
there is nothing toxic in it; without two kinds of labels every score is 0; whole texts are read; repeated rows give
equal rows; a row without doc_id is not held out and not learned from.
"""

from __future__ import annotations

import pickle
import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BROADCAST_IDS, Rolling, fold, map_texts, stored, table

#: Embedding rows and width; filters of each width.
ROWS, DIM, WIDTHS, FILTERS = 1 << 16, 16, (1, 2, 3), 10
BEGINNING, AT = 4, 0.7
#: Texts of a batch and toxic ones among them; a lone shard is gone through until it has given STEPS batches, or 60 times.
BATCH, TOXIC, STEPS = 50, 17, 1500
#: Rows and characters of a shard, about; rounds over many shards; tasks that train them; words whose vectors are held at once.
SHARD_ROWS, SHARD_CHARS, ROUNDS, TASKS, HELD_WORDS = 4096, 16_000_000, 6, 16, 400_000
#: Every KEPT-th row, by a hash of its id, is kept for the thresholds. Raw scores are counted in steps of 1 / GRID there.
KEPT, GRID = 6, 50
#: Sums over shards are whole numbers of these fractions, so that their order does not matter.
_FINE = float(1 << 32)

#: Bytes of text that are read at once.
PIECE = 500_000
_BREAK, _WORDS = re.compile(rb"[^0-9A-Za-z\x80-\xff]"), re.compile(rb"[0-9A-Za-z\x80-\xff]+")

_WORD = np.zeros(256, bool)
_WORD[128:] = True
for _c in range(128):
    _WORD[_c] = chr(_c).isalnum()


class Words:
    """Hashed rows of the words of texts, joined, with a blank (row 0) for each width after each text."""

    def __init__(self):
        self.rolling = Rolling()
        lower = np.arange(256)
        lower[65:91] += 32
        self.rolling.table = self.rolling.table[lower]

    def rows(self, texts: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(word rows, beginning rows, first position of each text)."""
        data = [t if isinstance(t, bytes) else (t or "").encode() for t in texts]
        ends = np.cumsum([len(d) + 1 for d in data])
        raw = np.frombuffer(b" ".join(data) + b" ", np.uint8)
        word = _WORD[raw]
        edge = np.flatnonzero(word[1:] != word[:-1]) + 1
        if word[0]:
            edge = np.r_[0, edge]
        start, end = edge[0::2], edge[1::2]
        sums = self.rolling.sums(raw)
        w = self.rolling.ranges(sums, start, end) % np.uint64(ROWS - 1) + np.uint64(1)
        b = self.rolling.ranges(sums, start, np.minimum(end, start + BEGINNING)) // np.uint64(7) % np.uint64(ROWS - 1) + np.uint64(1)
        upto = np.searchsorted(start, ends)
        n = np.diff(np.r_[0, upto])
        pad = len(WIDTHS)
        first = np.r_[0, np.cumsum(n + pad)[:-1]]
        at = np.arange(len(w)) + np.repeat(np.arange(len(n)) * pad, n)
        out = np.zeros((2, len(w) + pad * len(n)), np.int64)
        out[0, at], out[1, at] = w.astype(np.int64), b.astype(np.int64)
        return out[0], out[1], first


def _logit(p):
    return np.log(p) - np.log1p(-p)


class ConvModel:
    def __init__(self):
        self.ready = False

    def start(self, seed: int = 3) -> None:
        r = np.random.default_rng(seed)
        self.table = (r.standard_normal((ROWS, DIM)) * 0.1).astype(np.float32)
        self.table[0] = 0
        self.kernels = [(r.standard_normal((w, DIM, FILTERS)) * 0.3).astype(np.float32) for w in WIDTHS]
        self.bias = np.zeros(len(WIDTHS) * FILTERS, np.float32)
        self.out, self.out0 = (r.standard_normal(len(WIDTHS) * FILTERS) * 0.3).astype(np.float32), np.float32(0)
        self.shift: dict[int, float] = {}
        self.lang = np.zeros((ROWS, 0), np.float32)
        self.squares = [np.full_like(p, 1e-3) for p in (self.table, *self._dense())]

    def _vectors(self, w, b):
        return self.table[w] + self.table[b]

    def _pooled(self, w, b, first):
        """Max-pooled filters of each text. Words that occur again share one product."""
        both, at = np.unique(w * ROWS + b, return_inverse=True)
        x = self._vectors(both // ROWS, both % ROWS)
        out = np.empty((len(first), len(self.bias)), np.float32)
        # Windows that begin in the blanks of one text and end in the next text belong to neither.
        between = np.concatenate([first[1:] - j for j in range(1, len(WIDTHS))])
        for k, width in enumerate(WIDTHS):
            n = len(w) - len(WIDTHS) + 1
            conv = (x @ self.kernels[k][0])[at[:n]]
            for j in range(1, width):
                conv += (x @ self.kernels[k][j])[at[j : n + j]]
            conv[between] = -np.inf
            out[:, k * FILTERS : (k + 1) * FILTERS] = np.maximum.reduceat(conv, first, axis=0)
        return np.maximum(out + self.bias, 0)

    def _logit(self, pooled) -> np.ndarray:
        return pooled @ self.out + self.out0

    def fit(self, texts: list, labels: list[int], langs: list, epochs: int | None = None, batch: int = BATCH, rate: float = 0.05, seed: int = 3) -> ConvModel:
        """Train on these rows here, a sixth of them kept for the thresholds."""
        y = np.array(labels)
        if len(set(labels)) < 2:
            return self
        self.start(seed)
        docs = word_rows(texts)
        order = np.random.default_rng(seed).permutation(len(texts))
        held = max(1, len(order) // KEPT)
        check, train = order[:held], order[held:]
        self.passes([docs[i] for i in train], y[train], epochs or epochs_for(y[train]), rate, seed, batch)
        seen = Counter((langs[i], int(y[i]), bin_of(z)) for i, z in zip(check, self.raws([docs[i] for i in check]), strict=True))
        self.calibrate([(*k, n) for k, n in seen.items()])
        counts = {}
        self.count_words([docs[i] for i in train], [langs[i] for i in train], counts)
        return self.finish(counts)

    def passes(self, docs: list, y: np.ndarray, epochs: int, rate: float, seed: int, batch: int = BATCH, decay: bool = True) -> np.ndarray:
        """Go through all rows ``epochs`` times; the number of batches that changed each table row.

        A batch has a third of toxic rows where there are both kinds. The kind of which there are fewer is repeated
        until the other one is through, so that no row is left out of an epoch.
        """
        rng, touched = np.random.default_rng(seed), np.zeros(ROWS, np.int64)
        toxic = max(1, batch * TOXIC // BATCH)
        kinds = [(np.flatnonzero(y == v), n) for v, n in ((1, toxic), (0, batch - toxic))]
        kinds = [(ids, n) for ids, n in kinds if len(ids)]
        steps = max((-(-len(ids) // n) for ids, n in kinds), default=0)
        for epoch in range(epochs):
            step = rate * (1 - 0.8 * epoch / epochs) if decay else rate
            dealt = [np.resize(rng.permutation(ids), steps * n).reshape(steps, n) for ids, n in kinds]
            weight = np.concatenate([np.full(n, batch / (2 * n), np.float32) for _, n in kinds]) if kinds else None
            for k in range(steps):
                ids = np.concatenate([d[k] for d in dealt])
                touched[self._step([docs[i] for i in ids], y[ids].astype(np.float32), weight, step)] += 1
        return touched

    def _best(self, docs: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Pooled filters of each text before their bias, and (texts, filters, width) the word and beginning rows of the windows they come from."""
        parts, owner = [p for d in docs for p in d], np.repeat(np.arange(len(docs)), [len(d) for d in docs])
        top = np.empty((len(parts), len(self.bias)), np.float32)
        word, beginning = (np.empty((*top.shape, len(WIDTHS)), np.int64) for _ in range(2))
        lo = 0
        while lo < len(parts):
            hi, size = lo + 1, len(parts[lo][0])
            while hi < len(parts) and size + len(parts[hi][0]) <= HELD_WORDS:
                size += len(parts[hi][0])
                hi += 1
            w, b = (np.concatenate([p[k] for p in parts[lo:hi]]).astype(np.int64) for k in range(2))
            n = len(w) - len(WIDTHS) + 1
            ends = np.cumsum([len(p[0]) for p in parts[lo:hi]])
            x = self._vectors(w, b).T
            at = np.empty((hi - lo, len(self.bias)), np.int64)
            for k, width in enumerate(WIDTHS):
                conv = self.kernels[k][0].T @ x[:, :n]
                for j in range(1, width):
                    conv += self.kernels[k][j].T @ x[:, j : n + j]
                cols = slice(k * FILTERS, (k + 1) * FILTERS)
                first = 0
                for i, end in enumerate(ends):
                    at[i, cols] = conv[:, first : end - len(WIDTHS) + 1].argmax(axis=1) + first
                    first = end
                top[lo:hi, cols] = conv[np.arange(FILTERS), at[:, cols]]
            window = at[:, :, None] + np.arange(len(WIDTHS))
            word[lo:hi], beginning[lo:hi] = w[window], b[window]
            lo = hi
        if len(parts) == len(docs):
            return top, word, beginning
        pick = np.empty((len(docs), len(self.bias)), np.int64)
        for i in range(len(docs)):
            mine = np.flatnonzero(owner == i)
            pick[i] = mine[top[mine].argmax(axis=0)]
        f = np.arange(len(self.bias))
        return top[pick, f], word[pick, f], beginning[pick, f]

    def raws(self, docs: list, run: int = 256) -> np.ndarray:
        """Logits of texts given as word rows."""
        z = [self._logit(np.maximum(self._best(docs[k : k + run])[0] + self.bias, 0)) for k in range(0, len(docs), run)]
        return np.concatenate(z) if z else np.zeros(0)

    def _step(self, docs: list, y, weight, step) -> np.ndarray:
        """One batch; the table rows it changed."""
        pooled, word, beginning = self._best(docs)
        act = np.maximum(pooled + self.bias, 0)
        z = np.clip(act @ self.out + self.out0, -30, 30)
        g = ((1 / (1 + np.exp(-z)) - y) * weight / len(y)).astype(np.float32)
        g_act = g[:, None] * self.out[None, :] * (act > 0)
        x = self._vectors(word, beginning)  # texts, filters, width, dim
        grads, rows, gx = [], [], []
        for k, width in enumerate(WIDTHS):
            cols = slice(k * FILTERS, (k + 1) * FILTERS)
            gk = g_act[:, cols]
            gw = np.zeros_like(self.kernels[k])
            for j in range(width):
                gw[j] = np.einsum("tf,tfd->df", gk, x[:, cols, j])
                one = (gk[:, :, None] * self.kernels[k][j].T[None]).reshape(-1, DIM)
                rows += [word[:, cols, j].ravel(), beginning[:, cols, j].ravel()]
                gx += [one, one]
            grads.append(gw)
        grads += [g_act.sum(axis=0), act.T @ g + 1e-4 * self.out]
        rows, gx = np.concatenate(rows), np.concatenate(gx)
        some = (rows > 0) & gx.any(axis=1)
        rows, back = np.unique(rows[some], return_inverse=True)
        gt = np.zeros((len(rows), DIM), np.float32)
        np.add.at(gt, back, gx[some])
        self.squares[0][rows] += gt * gt
        self.table[rows] -= step * gt / np.sqrt(self.squares[0][rows])
        for p, s, gr in zip(self._dense(), self.squares[1:], grads, strict=True):
            s += gr * gr
            p -= step * gr / np.sqrt(s)
        self.out0 -= step * g.sum()
        return rows

    def _dense(self) -> list[np.ndarray]:
        return [*self.kernels, self.bias, self.out]

    def _flat(self) -> np.ndarray:
        """All parameters but the table, and their squared gradients."""
        return np.concatenate([p.ravel() for p in (*self._dense(), *self.squares[1:], self.out0)], dtype=float)

    def copy(self) -> ConvModel:
        return pickle.loads(pickle.dumps(self, 5))

    def add_to(self, sums: dict, before: ConvModel, touched: np.ndarray) -> None:
        """Add what this copy of ``before`` has learned."""
        if not sums:
            sums |= {"copies": 0, "touched": np.zeros(ROWS, np.int64), "table": np.zeros((ROWS, DIM), np.int64), "squares": np.zeros((ROWS, DIM), np.int64), "flat": np.zeros(len(self._flat()), np.int64)}
        sums["copies"] += 1
        sums["touched"] += touched
        n = touched[:, None] * _FINE
        sums["table"] += np.rint((self.table.astype(float) - before.table) * n).astype(np.int64)
        sums["squares"] += np.rint((self.squares[0].astype(float) - before.squares[0]) * n).astype(np.int64)
        sums["flat"] += np.rint((self._flat() - before._flat()) * _FINE).astype(np.int64)

    def average(self, sums: dict) -> None:
        """Take over the mean of what the copies learned: of a table row by the batches that changed it."""
        n = np.maximum(sums["touched"], 1)[:, None] * _FINE
        self.table += (sums["table"] / n).astype(np.float32)
        self.squares[0] += (sums["squares"] / n).astype(np.float32)
        flat, at = self._flat() + sums["flat"] / (_FINE * sums["copies"]), 0
        for p in (*self._dense(), *self.squares[1:]):
            p[...] = flat[at : at + p.size].reshape(p.shape)
            at += p.size
        self.out0 = np.float32(flat[at])

    def calibrate(self, seen: list[tuple]) -> None:
        """Thresholds from all kept rows, counted as (lang, label, step of the raw score, rows)."""

        def best(rows: list[tuple]) -> float | None:
            steps = sorted({r[2] for r in rows})
            n = np.zeros((2, len(steps)))
            for _, label, step, k in rows:
                n[label, np.searchsorted(steps, step)] += k
            total = n.sum(axis=1)
            if total.min() < 3:
                return None
            z = np.array(steps) / GRID
            cuts = np.r_[z[0] - 1, (z[1:] + z[:-1]) / 2, z[-1] + 1]
            below = np.concatenate((np.zeros((2, 1)), n.cumsum(axis=1)), axis=1)
            # Weighted so that a false alarm costs as much as three misses; ties go to the middle of the best range.
            cost = 3 * (total[0] - below[0]) / total[0] + below[1] / total[1]
            good = np.flatnonzero(cost <= cost.min() + 1e-9)
            return float((cuts[good[0]] + cuts[good[-1]]) / 2)

        common, by_lang = best(seen), defaultdict(list)
        for r in seen:
            if r[0] is not None:
                by_lang[r[0]].append(r)
        own = {x: c for x, c in ((x, best(rows)) for x, rows in by_lang.items()) if c is not None}
        # Languages without a threshold of their own are one to the guess: they share the common one.
        self.names = [*sorted(own), None]
        self.shift = {-1: common if common is not None else 0.0}
        self.shift |= {k: own.get(x, self.shift[-1]) for k, x in enumerate(self.names)}

    def count_words(self, docs: list, langs: list, counts: dict) -> None:
        """Add the words of the texts to the counts of their languages (by number in ``names``)."""
        for d, lang in zip(docs, langs, strict=True):
            if lang is not None:
                k = self.names.index(lang) if lang in self.names else len(self.names) - 1
                counts.setdefault(k, np.zeros(ROWS, np.int64))
                for w, _ in d:
                    counts[k] += np.bincount(w, minlength=ROWS)

    def finish(self, counts: dict) -> ConvModel:
        """Set the guess of languages from the words of all training rows."""
        found = sorted(counts)
        all_words = np.stack([counts[k] for k in found], axis=1) + 0.3 if found else np.ones((ROWS, 0))
        all_words[0] = 1
        self.lang = np.log(all_words / all_words.sum(axis=0)).astype(np.float32)
        self.shift = {-1: self.shift[-1]} | {i: self.shift[k] for i, k in enumerate(found)}
        self.squares = None
        self.ready = True
        return self

    def score(self, texts: list, words: Words) -> np.ndarray:
        if not self.ready:
            return np.zeros(len(texts))
        pooled = np.zeros((len(texts), len(self.bias)), np.float32)
        likely = np.zeros((len(texts), self.lang.shape[1]))
        some = np.zeros(len(texts), bool)
        for rows, run in _parts(texts):
            w, b, first = words.rows(run)
            np.maximum.at(pooled, rows, self._pooled(w, b, first))
            np.logical_or.at(some, rows, np.add.reduceat((w > 0).astype(int), first) > 0)
            if likely.shape[1]:
                np.add.at(likely, rows, np.add.reduceat(self.lang[w], first, axis=0))
        # The likeliest language of each text; -1 if none was learned.
        guess = likely.argmax(axis=1) if likely.shape[1] else np.full(len(texts), -1)
        cut = np.array([self.shift[int(k)] for k in guess])
        z = self._logit(pooled).astype(float)
        return np.where(some, 1 / (1 + np.exp(-np.clip(z - cut + _logit(AT), -30, 30))), 0.0)


def _parts(texts: list) -> Iterator[tuple[list[int], list[bytes]]]:
    """Runs of (text number, part of its bytes) of about PIECE bytes.

    A long text is cut between words, and a part begins with the last words of the one before, as many as the
    widest filter needs; a word of more than PIECE bytes may be cut.
    """
    rows, run, size = [], [], 0
    for i, t in enumerate(texts):
        data, at, back = (t or "").encode(), 0, 0
        while True:
            end = min(len(data), at + PIECE)
            if end < len(data):
                m = _BREAK.search(data, end, end + PIECE)
                end = m.start() if m else end
            rows.append(i)
            run.append(data[back:end])
            size += end - back
            if size >= PIECE or len(run) >= 512:
                yield rows, run
                rows, run, size = [], [], 0
            if end >= len(data):
                break
            heads = [m.start() for m in _WORDS.finditer(data, max(at, end - 4096), end)]
            at, back = end, heads[-min(len(heads), max(WIDTHS) - 1)] if heads else end
    if run:
        yield rows, run


def word_rows(texts: list) -> list[list[tuple[np.ndarray, np.ndarray]]]:
    """For each text its parts (``_parts``), each as (word rows, beginning rows) with its blanks."""
    out, words = [[] for _ in texts], Words()
    for rows, run in _parts(texts):
        w, b, first = words.rows(run)
        for i, lo, hi in zip(rows, first, [*first[1:], len(w)], strict=True):
            out[i].append((w[lo:hi].astype(np.uint16), b[lo:hi].astype(np.uint16)))
    return out


def epochs_for(y: np.ndarray) -> int:
    """A small set of rows is gone through more often, as the batches are what the rare words learn from."""
    toxic = int((y == 1).sum())
    return max(ROUNDS, min(60, -(-STEPS // max(1, -(-toxic // TOXIC), -(-(len(y) - toxic) // (BATCH - TOXIC))))))


def bin_of(z: float) -> int:
    return int(np.rint(np.clip(z, -1000, 1000) * GRID))


def _pack(t: pa.Table) -> pa.Table:
    """The rows of one shard, in order of their ids, as one row."""
    t = t.sort_by("doc_id")
    docs = word_rows(t.column("text").to_pylist())
    parts = [p for d in docs for p in d]
    raw = [np.array([len(d) for d in docs], np.int32), np.array([len(w) for w, _ in parts], np.int32), *(np.concatenate([p[k] for p in parts]) for k in range(2)), t.column("toxic").to_numpy().astype(np.int8)]
    cols = {name: pa.array([x.tobytes()], pa.binary()) for name, x in zip(("parts", "sizes", "word", "beginning", "toxic"), raw, strict=True)}
    return pa.table({"shard": pa.array([t.column("shard")[0].as_py()], pa.int64())} | cols | {"langs": pa.array([t.column("lang").to_pylist()], pa.list_(pa.string()))})


def _unpack(batch: pa.RecordBatch) -> Iterator[tuple[int, list, np.ndarray, list]]:
    """(shard, texts as word rows, labels, languages) of each packed row."""
    for r in range(batch.num_rows):
        n, sizes, w, b, y = (np.frombuffer(batch.column(c)[r].as_buffer(), kind) for c, kind in enumerate((np.int32, np.int32, np.uint16, np.uint16, np.int8), 1))
        ends = np.cumsum(sizes, dtype=np.int64)
        parts = [(w[hi - k : hi], b[hi - k : hi]) for hi, k in zip(ends, sizes, strict=True)]
        upto = np.cumsum(n)
        yield batch.column(0)[r].as_py(), [parts[hi - k : hi] for hi, k in zip(upto, n, strict=True)], y, batch.column(6)[r].as_py()


def train(docs: DataFrame, labels: DataFrame) -> ConvModel:
    """Fit on every labelled row outside the held-out fold (crc32(doc_id) mod 3 = 1), whole texts, on the executors.

    Of rows that repeat a doc_id the first text and the larger label are taken.
    """
    known = labels.where((fold("doc_id", 3) != 1) & F.col("toxic").isin(0, 1)).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    known = stored(known, "known")
    if known.count() <= BROADCAST_IDS:
        known = F.broadcast(known)
    text = F.min(F.struct("text", "lang"))
    rows = docs.where("text IS NOT NULL").select("doc_id", "text", "lang").join(known, "doc_id").groupBy("doc_id", "toxic").agg(text.alias("t")).select("doc_id", "toxic", "t.text", F.col("t.lang").cast("string").alias("lang"))
    mark = F.xxhash64("doc_id", F.lit(77))
    rows = stored(rows.withColumn("kept", F.pmod(mark, F.lit(KEPT)) == 0), "labelled")
    size = rows.agg(F.sum(F.col("toxic")), F.count(F.lit(1)), F.sum((~F.col("kept")).cast("long")), F.sum(F.when(~F.col("kept"), F.char_length("text")))).first()
    model = ConvModel()
    if not size[0] or size[0] == size[1] or not size[2]:
        return model
    model.start()
    shards = max(1, -(-size[2] // SHARD_ROWS), -(-size[3] // SHARD_CHARS))
    dealt = rows.where("NOT kept").withColumn("shard", F.pmod(F.xxhash64("doc_id", F.lit(78)), F.lit(shards)))
    kind = "shard long, parts binary, sizes binary, word binary, beginning binary, toxic binary, langs array<string>"
    packed = stored(dealt.select("shard", "doc_id", "toxic", "text", "lang").groupBy("shard").applyInArrow(_pack, kind), "words").coalesce(TASKS)
    rounds = 1 if shards == 1 else ROUNDS
    for k in range(rounds):
        _round(packed, model, 0.05 * (1 - 0.8 * k / rounds), k, shards == 1)
    model.calibrate(_kept_scores(rows.where("kept"), model))
    return model.finish(_word_counts(packed, model))


def _round(packed: DataFrame, model: ConvModel, rate: float, k: int, alone: bool) -> None:
    """Every shard trains a copy of the model on all of its rows; the model becomes their mean."""
    shared = packed.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        sums: dict = {}
        for batch in batches:
            for shard, docs, y, _ in _unpack(batch):
                own = shared.value.copy()
                touched = own.passes(docs, y, epochs_for(y) if alone else 1, rate, 3 + shard * ROUNDS + k, decay=alone)
                own.add_to(sums, shared.value, touched)
        if sums:
            yield from _slices(sums)

    # Summed by slices of the table on the executors, so that the driver gets one model's size whatever the number of tasks.
    total: dict = {}
    for r in packed.mapInArrow(run, _SUMS).groupBy("slice").applyInArrow(_added, _SUMS).collect():
        copies, (ids, touched, table_sum, squares, flat) = r[1], (np.frombuffer(x, np.int64) for x in r[2:])
        if not total:
            total = {"copies": 0, "touched": np.zeros(ROWS, np.int64), "table": np.zeros((ROWS, DIM), np.int64), "squares": np.zeros((ROWS, DIM), np.int64), "flat": np.zeros(1, np.int64)}
        total["copies"] += copies
        total["touched"][ids] = touched
        total["table"][ids] = table_sum.reshape(-1, DIM)
        total["squares"][ids] = squares.reshape(-1, DIM)
        if copies:
            total["flat"] = flat
    shared.destroy()
    model.average(total)


_SUMS = "slice int, copies long, ids binary, touched binary, rows binary, squares binary, flat binary"


def _sums_row(k: int, copies: int, raw: list[np.ndarray]) -> list[pa.Array]:
    return [pa.array([k], pa.int32()), pa.array([copies], pa.int64()), *(pa.array([np.ascontiguousarray(x, np.int64).tobytes()], pa.binary()) for x in raw)]


def _slices(sums: dict, n: int = 8) -> Iterator[pa.RecordBatch]:
    """The sums of a task: slices 0 to n - 1 of the table rows it changed, and the rest as slice n."""
    none, names = np.zeros(0, np.int64), [c.split()[0] for c in _SUMS.split(", ")]
    for k in range(n):
        ids = np.flatnonzero(sums["touched"][k * ROWS // n : (k + 1) * ROWS // n]) + k * ROWS // n
        yield pa.RecordBatch.from_arrays(_sums_row(k, 0, [ids, sums["touched"][ids], sums["table"][ids], sums["squares"][ids], none]), names=names)
    yield pa.RecordBatch.from_arrays(_sums_row(n, sums["copies"], [none, none, none, none, sums["flat"]]), names=names)


def _added(t: pa.Table) -> pa.Table:
    """One row of the sums of a slice, from those of all tasks."""
    rows = [[np.frombuffer(t.column(c)[r].as_buffer(), np.int64) for c in range(2, 7)] for r in range(t.num_rows)]
    ids, at = np.unique(np.concatenate([r[0] for r in rows]), return_inverse=True)
    out, lo = [np.zeros((len(ids), d), np.int64) for d in (1, DIM, DIM)], 0
    for r in rows:
        mine = at[lo : lo + len(r[0])]
        lo += len(mine)
        for total, x in zip(out, r[1:4], strict=True):
            total[mine] += x.reshape(len(mine), total.shape[1])
    return pa.Table.from_arrays(_sums_row(t.column("slice")[0].as_py(), sum(t.column("copies").to_pylist()), [ids, *out, sum(r[4] for r in rows)]), names=t.column_names)


def _kept_scores(rows: DataFrame, model: ConvModel) -> list[tuple]:
    """(lang, label, step of the raw score, rows) over all kept rows."""
    shared = rows.sparkSession.sparkContext.broadcast(model)

    def fn(ids, texts):
        return {"lang": ids[0], "toxic": ids[1], "step": [bin_of(z) for z in shared.value.raws(word_rows(texts))]}

    got = map_texts(rows.select("lang", "toxic", "text"), fn, "lang string, toxic int, step int", limit=500_000)
    return [tuple(r) for r in got.groupBy("lang", "toxic", "step").count().collect()]


def _word_counts(packed: DataFrame, model: ConvModel) -> dict[int, np.ndarray]:
    """Words of all training rows by language, as ``ConvModel.count_words`` numbers them."""
    shared = packed.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        counts: dict = {}
        for batch in batches:
            for _, docs, _, langs in _unpack(batch):
                shared.value.count_words(docs, langs, counts)
        for k, n in counts.items():
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([n.tobytes()], pa.binary())], names=["k", "n"])

    out: dict = {}
    for k, n in packed.mapInArrow(run, "k int, n binary").collect():
        out[k] = out.get(k, 0) + np.frombuffer(n, np.int64)
    return out


def score(docs: DataFrame, model: ConvModel) -> DataFrame:
    """(doc_id, score) of every whole text."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    words: list[Words] = []

    def fn(ids, texts):
        if not words:
            words.append(Words())
        return {"doc_id": ids[0], "score": shared.value.score(texts, words[0])}

    kind = docs.schema["doc_id"].dataType.simpleString()
    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {kind}, score double", limit=500_000)


def keep_clean(docs: DataFrame, model: ConvModel, at: float = AT) -> DataFrame:
    """``docs`` whose texts score below ``at``; all columns stay."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    words: list[Words] = []
    at_text = docs.columns.index("text")

    def clean(batches):
        from .common import chunks, sliced

        if not words:
            words.append(Words())
        for batch in sliced(batches):
            texts = batch.column(at_text).to_pylist()
            keep = [shared.value.score(texts[a:b], words[0]) < at for a, b in chunks(texts, 500_000)]
            yield batch.filter(pa.array(np.concatenate(keep))) if keep else batch

    # Columns travel by number: a name may hold a dot, which mapInArrow does not take.
    numbered = docs.toDF(*[f"c{i}" for i in range(len(docs.columns))])
    return numbered.mapInArrow(clean, numbered.schema).toDF(*docs.columns)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    out = score(docs, train(docs, table(spark, sf_dir, "labels", "doc_id", "toxic")))
    return out.select("doc_id", F.coalesce(fold("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= AT).cast("int").alias("predicted"))
