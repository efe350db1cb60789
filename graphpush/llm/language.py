"""Language identification: multinomial naive Bayes over hashed character n-grams.

Training counts n-grams of ``orders`` lengths (characters of the lower-cased
text, with everything but letters as blanks) per language; the smoothed
log-probability matrix (2^bits rows, one column a language) is of fixed size and
goes to the workers with the function. A batch is scored as one gather of matrix
rows summed by document.

Defined results: null texts, and texts without a letter, give ``und`` with score
0; an empty training set gives ``und`` for all; whole texts are read, whatever
their length (in parts; an n-gram at the end of a part may take a blank instead of the next); repeated rows give equal rows; ties go to the first language by name; a row
without doc_id is not held out and not learned from.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_sample, fold, map_texts, sliced, table

_LETTER = regex.compile(r"\p{L}")
#: Characters of text that are read at once.
PIECE = 250_000
_LETTERS: list[np.ndarray] = []


def letters() -> np.ndarray:
    """The code points that are letters, as 0 and 1 by number; made once a process."""
    if not _LETTERS:
        _LETTERS.append(np.array([chr(c).isalpha() for c in range(0x110000)], np.uint32))
    return _LETTERS[0]


def pieces(texts: list) -> Iterator[tuple[list[int], list[str]]]:
    """Runs of (text number, part of the text) of about PIECE characters, each text between blanks."""
    rows, run, size = [], [], 0
    for i, t in enumerate(texts):
        t = f" {t or ''} "
        for at in range(0, len(t), PIECE):
            rows.append(i)
            run.append(t[at : at + PIECE])
            size += len(run[-1])
            if size >= PIECE:
                yield rows, run
                rows, run, size = [], [], 0
    if run:
        yield rows, run


def grams(run: list[str], orders: tuple[int, ...], bits: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each order: hashed n-gram of characters at every place of the joined parts, and where the parts begin.

    All but letters count as blanks. An n-gram that runs past a part's end takes the next part's first characters,
    which is a blank between texts and the text itself within one.
    """
    data = [t.lower().encode("utf-32-le") for t in run]
    starts = np.cumsum([0, *[len(d) // 4 for d in data[:-1]]])
    codes = np.frombuffer(b"".join(data) + b" \0\0\0" * max(orders), np.uint32)
    codes = np.where(letters()[codes] > 0, codes, np.uint32(32))
    n = len(codes) - max(orders)
    for k in orders:
        h = np.zeros(n, np.uint32)
        for j in range(k):
            h = h * np.uint32(0x01000193) + codes[j : j + n] * np.uint32(0x9E3779B1)
        h ^= h >> np.uint32(15)
        h *= np.uint32(0x85EBCA6B)
        yield h >> np.uint32(32 - bits), starts


class LanguageModel:
    def __init__(self, orders: tuple[int, ...] = (1, 2, 3), bits: int = 16):
        self.orders, self.bits = orders, bits
        self.names: list[str] = []
        self.logp: dict[int, np.ndarray] = {}
        self.prior = np.zeros(0)

    def fit(self, sample: DataFrame, text: str = "text", lang: str = "lang") -> LanguageModel:
        """Counts are made on the executors; the driver gets one fixed-size block a task and language."""
        orders, bits = self.orders, self.bits

        def count(batches):
            import pyarrow as pa

            sums: dict[str, list[np.ndarray]] = {}
            docs: dict[str, int] = {}
            for batch in sliced(batches):
                for name, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    if not t or not _LETTER.search(t):
                        continue
                    mine = sums.setdefault(name, [np.zeros(1 << bits, np.float32) for _ in orders])
                    docs[name] = docs.get(name, 0) + 1
                    for _, run in pieces([t]):
                        for slot, (h, _) in zip(mine, grams(run, orders, bits), strict=True):
                            slot += np.bincount(h, minlength=1 << bits)
            if sums:
                names = list(sums)
                yield pa.RecordBatch.from_arrays([pa.array(names), pa.array([docs[x] for x in names], pa.int64()), pa.array([np.concatenate(sums[x]).tobytes() for x in names])], names=["lang", "n", "counts"])

        rows = sample.select(F.col(lang), F.col(text)).where(F.col(lang).isNotNull()).repartition(8).mapInArrow(count, "lang string, n long, counts binary").collect()
        self.names = sorted({r["lang"] for r in rows})
        if not self.names:
            return self
        total = np.zeros((len(self.names), len(orders), 1 << bits))
        n = np.zeros(len(self.names))
        for r in rows:
            k = self.names.index(r["lang"])
            total[k] += np.frombuffer(r["counts"], np.float32).reshape(len(orders), -1)
            n[k] += r["n"]
        self.prior = np.log(n / n.sum())
        smooth = total + 0.5
        smooth /= smooth.sum(axis=2, keepdims=True)
        for j, k in enumerate(orders):
            self.logp[k] = np.ascontiguousarray(np.log(smooth[:, j, :]).T)
        return self

    def scores(self, texts: list) -> np.ndarray:
        """Log-posterior (up to a constant) of each text and language; blanks-only n-grams weigh alike."""
        out = np.tile(self.prior, (len(texts), 1))
        for rows, run in pieces(texts):
            for k, (h, starts) in zip(self.orders, grams(run, self.orders, self.bits), strict=True):
                np.add.at(out, rows, np.add.reduceat(self.logp[k][h], starts, axis=0))
        return out

    def predict(self, texts: list) -> tuple[list[str], list[float]]:
        if not texts:
            return [], []
        if not self.names:
            return ["und"] * len(texts), [0.0] * len(texts)
        s = self.scores(texts)
        best = s.argmax(axis=1)
        p = 1 / np.exp(np.minimum(s - s.max(axis=1, keepdims=True), 0)).sum(axis=1)
        known = [bool(t) and bool(_LETTER.search(t)) for t in texts]
        return [self.names[b] if k else "und" for b, k in zip(best, known, strict=True)], [float(x) if k else 0.0 for x, k in zip(p, known, strict=True)]


def train(docs: DataFrame, sample_rows: int = 12_000) -> LanguageModel:
    """Fit on about ``sample_rows`` rows of known language outside the held-out fold (crc32(doc_id) mod 4 = 2)."""
    rows = docs.where((fold("doc_id", 4) != 2) & F.col("lang").isNotNull())
    return LanguageModel().fit(bounded_sample(rows, "doc_id", sample_rows))


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """(doc_id, lang_pred, score) of every whole text."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def fn(ids, texts):
        lang, score = shared.value.predict(texts)
        return {"doc_id": ids[0], "lang_pred": lang, "score": score}

    kind = docs.schema["doc_id"].dataType.simpleString()
    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {kind}, lang_pred string, score double", limit=1_000_000)


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    out = identify(docs, train(docs))
    return out.select("doc_id", F.coalesce(fold("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")
