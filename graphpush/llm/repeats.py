"""Exact removal of repeated passages, by sorted suffixes.

A byte of a document is removed if a ``length``-byte string over it also starts in
a document with a smaller doc_id, judged on the input. Strings are bytes of the
UTF-8 text and never cross documents.

Every string is assigned to one anchor in it: the ``gram``-byte piece with the
smallest hash (the first of equals), which depends on the string's bytes alone,
so equal strings have equal anchors at equal places. Strings of one anchor
occurrence are consecutive and form one context. The texts are written as runs of
about PIECE bytes. Pass one brings the anchors of all runs together by bucket and
sends each run a bit for each of its anchors that two documents share (anchors
that meet in 32 bits of a bucket cost time only); nothing of it reaches the
driver. Pass two groups the contexts of shared anchors; contexts that are equal
as a whole need no sorting; the strings of the others are sorted as suffixes to
depth ``length`` and runs of equal ones give the smallest document.

Defined results: null texts are empty; texts shorter than ``length`` bytes keep
all; rows without doc_id are neither removed nor counted; repeated rows of one
doc_id do not remove each other; an empty table gives an empty result; texts of
any length are cut into overlapping pieces and covered whole.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Rolling, mix64, release, sliced, stored, table
from .suffixes import suffix_order

#: Bytes handled at once in a worker, anchors and context bytes of one reduce group.
PIECE, GROUP_ANCHORS, GROUP_BYTES = 1 << 20, 4_000_000, 5_000_000


class Anchors:
    """Anchor occurrences of a run of documents."""

    def __init__(self, length: int, gram: int):
        self.length, self.gram, self.rolling = length, gram, Rolling()

    def find(self, data: list[bytes]):
        """(buffer, anchor hash, first string start, number of strings, document index) over the joined buffer."""
        length, gram = self.length, self.gram
        raw = np.frombuffer(b"".join(data), np.uint8)
        sizes = np.array([len(d) for d in data], np.int64)
        if len(raw) < length:
            return raw, *(np.zeros(0, np.int64),) * 4
        sums = self.rolling.sums(raw)
        n = len(raw) - gram + 1
        h = mix64((sums[gram:] - sums[:-gram]) * self.rolling.down[:n])
        key = (h & ~np.uint64(0xFFFFFFFF)) | np.arange(n, dtype=np.uint64)
        width, step, low = length - gram + 1, 1, key
        while step * 2 <= width:
            low = np.minimum(low[:-step], low[step:])
            step *= 2
        if step < width:
            low = np.minimum(low[: len(low) - (width - step)], low[width - step :])
        pick = (low & np.uint64(0xFFFFFFFF)).astype(np.int64)
        ends = np.cumsum(sizes)
        doc = np.repeat(np.arange(len(data)), sizes)[: len(pick)]
        ok = np.arange(len(pick)) + length <= ends[doc]
        at = np.flatnonzero(ok)
        if not len(at):
            return raw, *(np.zeros(0, np.int64),) * 4
        p, d = pick[at], doc[at]
        new = np.r_[True, (p[1:] != p[:-1]) | (d[1:] != d[:-1])]
        head = np.flatnonzero(new)
        return raw, h[p[head]], at[head], np.diff(np.r_[head, len(at)]), d[head]


def _pieces(batches: Iterator[pa.RecordBatch], length: int, most: int):
    """Runs of (doc_id, text key, offset, bytes) of about ``most`` bytes; long texts overlap by ``length - 1``."""
    run, size = [], 0
    for batch in sliced(batches):
        for doc, key, text in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            data = (text or "").encode()
            for at in range(0, max(1, len(data) - length + 1), most):
                piece = data[at : at + most + length - 1]
                run.append((doc, key, at, piece))
                size += len(piece)
                if size >= most:
                    yield run
                    run, size = [], 0
    if run:
        yield run


def _docs(docs: DataFrame) -> DataFrame:
    return docs.where(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("key"), "text")


def _runs(docs: DataFrame, length: int) -> DataFrame:
    """The pieces of the texts as a written table of runs: both passes then see the same runs under the same numbers."""
    most = PIECE

    def pack(batches):
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 32
        squeeze = zstandard.ZstdCompressor(level=1).compress
        for i, run in enumerate(_pieces(batches, length, most)):
            doc, key, at = (np.array([x[k] for x in run], np.int64).tobytes() for k in range(3))
            size = np.array([len(x[3]) for x in run], np.int64).tobytes()
            yield pa.RecordBatch.from_arrays([pa.array([number + i]), *(pa.array([x], pa.binary()) for x in (doc, key, at, size, squeeze(b"".join(x[3] for x in run))))], names=["run", "doc", "key", "at", "size", "text"])

    return stored(docs.mapInArrow(pack, "run long, doc binary, key binary, at binary, size binary, text binary"), "repeat-runs")


def _unpacked(batches: Iterator[pa.RecordBatch]):
    """(batch, row, run number, doc ids, text keys, offsets, sizes, pieces) of each run."""
    expand = zstandard.ZstdDecompressor().decompress
    for batch in batches:
        for i in range(batch.num_rows):
            run, *packed, text = (batch.column(batch.schema.get_field_index(c))[i].as_py() for c in ("run", "doc", "key", "at", "size", "text"))
            doc, key, at, size = (np.frombuffer(x, np.int64) for x in packed)
            text, ends = expand(text), np.cumsum(size)
            yield batch, i, run, doc, key, at, size, [text[e - n : e] for e, n in zip(ends.tolist(), size.tolist(), strict=True)]


def _distinct(h: np.ndarray, d: np.ndarray, buckets: int):
    """A run's distinct anchors by bucket and place in it: (bucket, place, whether two documents of the run hold it, number of each occurrence)."""
    name = (h % np.uint64(buckets)) << np.uint64(32) | (h // np.uint64(buckets)) & np.uint64(0xFFFFFFFF)
    name, back = np.unique(name, return_inverse=True)
    low, high = np.full(len(name), np.iinfo(np.int64).max), np.full(len(name), np.iinfo(np.int64).min)
    np.minimum.at(low, back, d)
    np.maximum.at(high, back, d)
    return (name >> np.uint64(32)).astype(np.int64), (name & np.uint64(0xFFFFFFFF)).astype(np.uint32), high > low, back


def _shared(runs: DataFrame, length: int, gram: int, buckets: int) -> DataFrame:
    """(run, found): for each run that has anchors of two documents, its (bucket, flags) in the order of ``_distinct``."""

    def emit(batches):
        anchors = Anchors(length, gram)
        for _, _, run, doc, _, _, _, data in _unpacked(batches):
            _, h, _, _, d = anchors.find(data)
            if not len(h):
                continue
            part, place, many, _ = _distinct(h.astype(np.uint64), doc[d], buckets)
            cut = np.flatnonzero(np.diff(part)) + 1
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(part[np.r_[0, cut]]),
                    pa.array(np.full(len(cut) + 1, run)),
                    pa.array(np.full(len(cut) + 1, doc.min())),
                    pa.array(np.full(len(cut) + 1, doc.max())),
                    pa.array([x.tobytes() for x in np.split(place, cut)], pa.binary()),
                    pa.array([np.packbits(x).tobytes() for x in np.split(many, cut)], pa.binary()),
                ],
                names=["bucket", "run", "lo", "hi", "anchors", "many"],
            )

    def meet(group: pa.Table) -> pa.Table:
        # Runs of one and the same document (a long text) do not make an anchor shared.
        group = group.combine_chunks()
        places = [np.frombuffer(x, np.uint32) for x in group.column("anchors").to_pylist()]
        size = np.array([len(x) for x in places])
        many = np.concatenate([np.unpackbits(np.frombuffer(x, np.uint8), count=n) for x, n in zip(group.column("many").to_pylist(), size, strict=True)]).astype(bool)
        lo, hi = (np.repeat(group.column(c).to_numpy(), size) for c in ("lo", "hi"))
        place, back = np.unique(np.concatenate(places), return_inverse=True)
        first, last = np.full(len(place), np.iinfo(np.int64).max), np.full(len(place), np.iinfo(np.int64).min)
        np.minimum.at(first, back, lo)
        np.maximum.at(last, back, hi)
        times = np.bincount(back, minlength=len(place))
        both = np.zeros(len(place), bool)
        both[back[many]] = True
        flags = np.split((both | (times > 1) & (last > first))[back], np.cumsum(size)[:-1])
        some = np.array([i for i, x in enumerate(flags) if x.any()], np.int64)
        return pa.table(
            {"run": group.column("run").take(some), "bucket": group.column("bucket").take(some), "flags": pa.array([np.packbits(flags[i]).tobytes() for i in some], pa.binary())},
            schema=pa.schema([("run", pa.int64()), ("bucket", pa.int64()), ("flags", pa.binary())]),
        )

    rows = runs.mapInArrow(emit, "bucket long, run long, lo long, hi long, anchors binary, many binary")
    flags = stored(rows.groupBy("bucket").applyInArrow(meet, "run long, bucket long, flags binary"), "repeat-flags")
    return flags.groupBy("run").agg(F.collect_list(F.struct("bucket", "flags")).alias("found"))  # bounded by the run's own anchors


def _context_hashes(buf: np.ndarray, at: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Hash of each context; runs of about PIECE bytes at a time, since the running sums take eight times the bytes."""
    rolling, out, i = Rolling(), np.empty(len(at), np.uint64), 0
    while i < len(at):
        j = max(i + 1, int(np.searchsorted(at, at[i] + PIECE)))
        lo, hi = int(at[i]), int(at[j - 1] + size[j - 1])
        out[i:j] = rolling.ranges(rolling.sums(buf[lo:hi]), at[i:j] - lo, at[i:j] - lo + size[i:j])
        i = j
    return out


def removed_by_group(h, doc, start, n, ctx_at, buf, length: int):
    """Spans (occurrence index, first byte, last byte + 1) that one group of contexts removes.

    ``ctx_at`` is where an occurrence's context starts in ``buf``; it has n + length - 1 bytes.
    """
    ch = _context_hashes(buf, ctx_at, n + length - 1)
    order = np.lexsort((doc, ch, h))
    h, doc, start, n, ctx_at, ch = h[order], doc[order], start[order], n[order], ctx_at[order], ch[order]
    new = np.r_[True, (h[1:] != h[:-1]) | (ch[1:] != ch[:-1])]
    head = np.flatnonzero(new)
    cls = np.cumsum(new) - 1
    low = doc[head][cls]
    whole = np.flatnonzero(doc > low)
    spans = [(order[whole], start[whole], start[whole] + n[whole] + length - 1)]
    # Anchors with several contexts: their strings, one context of each kind.
    ah = h[head]
    first = np.r_[True, ah[1:] != ah[:-1]]
    kinds = np.diff(np.r_[np.flatnonzero(first), len(ah)])
    rep = head[np.repeat(kinds > 1, kinds)]
    if len(rep):
        at = np.repeat(ctx_at[rep], n[rep]) + _within(n[rep])
        owner = np.repeat(np.arange(len(rep)), n[rep])
        so, diff = suffix_order(buf, at, length)
        run = np.cumsum(diff) - 1
        smallest = np.full(run[-1] + 1, np.iinfo(np.int64).max)
        np.minimum.at(smallest, run, doc[rep][owner[so]])
        hit = np.zeros(len(at), bool)
        hit[so] = doc[rep][owner[so]] > smallest[run]
        # Every occurrence of the kind in the kind's smallest document has the verdict of the representative.
        size = np.diff(np.r_[head, len(h)])
        same = np.repeat(rep, size[cls[rep]]) + _within(size[cls[rep]])
        back = np.repeat(np.arange(len(rep)), size[cls[rep]])
        keep = doc[same] == low[same]
        same, back = same[keep], back[keep]
        offset = np.cumsum(n[rep]) - n[rep]
        at = np.repeat(offset[back], n[same]) + _within(n[same])
        s = (np.repeat(start[same], n[same]) + _within(n[same]))[hit[at]]
        spans.append((np.repeat(order[same], n[same])[hit[at]], s, s + length))
    return tuple(np.concatenate(x) for x in zip(*spans, strict=True))


def _within(sizes: np.ndarray) -> np.ndarray:
    """0..size-1 for each size."""
    total = int(sizes.sum())
    return np.arange(total) - np.repeat(np.cumsum(sizes) - sizes, sizes)


def spans(docs: DataFrame, length: int = 50, gram: int = 19) -> DataFrame:
    """(doc_id, key, start, end): spans of bytes to remove; spans of a document may overlap."""
    volume = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = int(volume * 2 // (length - gram + 2) // GROUP_ANCHORS) + 1
    groups = int(volume // GROUP_BYTES) + 1
    runs = _runs(_docs(docs), length)
    marked = runs.join(_shared(runs, length, gram, buckets).hint("shuffle_hash"), "run")
    release(docs.sparkSession)

    def emit(batches):
        anchors = Anchors(length, gram)
        squeeze = zstandard.ZstdCompressor(level=1).compress
        for batch, row, _, doc, key, offset, size, data in _unpacked(batches):
            raw, h, s, n, d = anchors.find(data)
            h = h.astype(np.uint64)
            bucket, _, many, back = _distinct(h, doc[d], buckets)
            open_ = np.zeros(len(many), bool)
            for x in batch.column(batch.schema.get_field_index("found"))[row].as_py():
                i, j = np.searchsorted(bucket, [x["bucket"], x["bucket"] + 1])
                open_[i:j] = np.unpackbits(np.frombuffer(x["flags"], np.uint8), count=j - i)
            ok = np.flatnonzero(open_[back])
            if not len(ok):
                continue
            h, s, n, d = h[ok], s[ok], n[ok], d[ok]
            part = (mix64(h) % np.uint64(groups)).astype(np.int64)
            order = np.argsort(part, kind="stable")
            h, s, n, d, part = h[order], s[order], n[order], d[order], part[order]
            start = s - (np.cumsum(size) - size)[d] + offset[d]
            size_ = n + length - 1
            text = raw[np.repeat(s, size_) + _within(size_)]
            cut = np.flatnonzero(np.diff(part)) + 1
            edge = np.r_[0, np.cumsum(size_)]
            lo, hi = np.r_[0, cut], np.r_[cut, len(part)]
            cols = ([x[i:j].tobytes() for i, j in zip(lo, hi, strict=True)] for x in (h, doc[d], key[d], start, n.astype(np.int32)))
            ctx = [squeeze(text[edge[i] : edge[j]].tobytes()) for i, j in zip(lo, hi, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(part[lo]), *(pa.array(c, pa.binary()) for c in cols), pa.array(ctx, pa.binary())], names=["part", "h", "doc", "key", "start", "n", "ctx"])

    def settle(group: pa.Table) -> pa.Table:
        def col(name, kind, unpack=lambda x: x):
            return np.concatenate([np.frombuffer(unpack(x), kind) for x in group.column(name).to_pylist()])

        h, doc, key, start, n, buf = col("h", np.uint64), col("doc", np.int64), col("key", np.int64), col("start", np.int64), col("n", np.int32).astype(np.int64), col("ctx", np.uint8, zstandard.ZstdDecompressor().decompress)
        at = np.r_[0, np.cumsum(n + length - 1)[:-1]]
        i, s, e = removed_by_group(h, doc, start, n, at, buf, length)
        order = np.lexsort((s, key[i], doc[i]))
        i, s, e = i[order], s[order], e[order]
        d, k = doc[i], key[i]
        other = np.r_[True, (d[1:] != d[:-1]) | (k[1:] != k[:-1])][: len(i)]
        # Join what overlaps in one document: a new span begins past the furthest end so far.
        shift = np.cumsum(other) * (1 << 40)
        far = np.maximum.accumulate(e + shift)
        top = np.flatnonzero(other | np.r_[True, s[1:] + shift[1:] > far[:-1]][: len(i)])
        return pa.table({"doc_id": d[top], "key": k[top], "start": s[top], "end": np.maximum.reduceat(e, top) if len(i) else e})

    rows = marked.mapInArrow(emit, "part long, h binary, doc binary, key binary, start binary, n binary, ctx binary")
    return rows.groupBy("part").applyInArrow(settle, "doc_id long, key long, start long, end long")


def merged(starts, ends) -> list[tuple[int, int]]:
    """Disjoint maximal spans of a document, in order."""
    if starts is None or not len(starts):
        return []
    s, e = np.asarray(starts, np.int64), np.asarray(ends, np.int64)
    order = np.argsort(s, kind="stable")
    s, e = s[order], np.maximum.accumulate(e[order])
    top = np.flatnonzero(np.r_[True, s[1:] > e[:-1]])
    return list(zip(s[top].tolist(), e[np.r_[top[1:] - 1, len(s) - 1]].tolist(), strict=True))


def _with_spans(docs: DataFrame, length: int, gram: int, *columns: str) -> DataFrame:
    """(row of ``columns``, starts, ends, text) of every document."""
    per = stored(spans(docs, length, gram), "repeat-spans")
    release(docs.sparkSession)
    per = per.groupBy("doc_id", "key").agg(F.collect_list(F.struct("start", "end")).alias("x"))
    per = per.select(F.struct("doc_id", "key").alias("at"), F.col("x.start").alias("starts"), F.col("x.end").alias("ends"))
    # The rest of the row travels as one struct, so that no column of it can clash with a working column.
    rows = docs.select(F.struct(*[docs[f"`{c}`"] for c in columns]).alias("row"), F.struct(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("key")).alias("of"), "text")
    return rows.join(per, F.col("of") == F.col("at"), "left").select("row", "starts", "ends", "text")


def report(docs: DataFrame, length: int = 50, gram: int = 19) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every document."""

    def run(batches):
        for batch in sliced(batches):
            out = []
            for s, e, t in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3)), strict=True):
                data, cut = (t or "").encode(), merged(s, e)
                kept, at = hashlib.sha256(), 0
                for a, b in cut:
                    kept.update(data[at:a])
                    at = b
                kept.update(data[at:])
                out.append((len(data), sum(b - a for a, b in cut), len(cut), kept.hexdigest()))
            cols = list(zip(*out, strict=True)) if out else [[]] * 4
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.string())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return _with_spans(docs, length, gram, "doc_id").select("row.doc_id", "starts", "ends", "text").mapInArrow(run, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def remove(docs: DataFrame, length: int = 50, gram: int = 19) -> DataFrame:
    """``docs`` with the repeated bytes cut out of the texts; a character of which bytes are cut goes with them."""
    cols = docs.columns

    @F.pandas_udf("string")
    def cut_text(starts, ends, text):
        out = []
        for s, e, t in zip(starts, ends, text, strict=True):
            if t is None or s is None or not len(s):
                out.append(t)
                continue
            data, at, kept = t.encode(), 0, []
            for a, b in merged(list(s), list(e)):
                kept.append(data[at:a])
                at = b
            out.append(b"".join([*kept, data[at:]]).decode(errors="ignore"))
        import pandas as pd

        return pd.Series(out, dtype=object)

    joined = _with_spans(docs, length, gram, *cols)
    return joined.select(*[cut_text("starts", "ends", "text").alias("text") if c == "text" else F.col("row")[c].alias(c) for c in cols])


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "documents", "doc_id", "text"))


ORACLE_SQL = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
w AS (SELECT doc_id, p, substr(x, CAST(2 * p + 1 AS BIGINT), 100) AS s FROM (SELECT doc_id, x, unnest(range(0, CAST(length(x) // 2 - 49 AS BIGINT))) AS p FROM d WHERE length(x) >= 100)),
low AS (SELECT s, min(doc_id) AS m FROM w GROUP BY s HAVING min(doc_id) <> max(doc_id)),
hit AS (SELECT w.doc_id, w.p FROM w JOIN low ON w.s = low.s WHERE w.doc_id > low.m),
edge AS (SELECT doc_id, p, p - lag(p) OVER (PARTITION BY doc_id ORDER BY p) AS gap FROM hit),
grp AS (SELECT doc_id, p, sum(CASE WHEN gap IS NULL OR gap > 50 THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY p) AS g FROM edge),
sp AS (SELECT doc_id, g, min(p) AS a, max(p) + 50 AS b FROM grp GROUP BY doc_id, g),
kept AS (
  SELECT sp.doc_id, count(*) AS n, sum(b - a) AS r, string_agg(substr(x, CAST(2 * coalesce(prev, 0) + 1 AS BIGINT), CAST(2 * (a - coalesce(prev, 0)) AS BIGINT)), '' ORDER BY a) AS t, max(b) AS e
  FROM (SELECT *, lag(b) OVER (PARTITION BY doc_id ORDER BY a) AS prev FROM sp) sp JOIN d USING (doc_id) GROUP BY sp.doc_id
)
SELECT d.doc_id, CAST(length(x) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(r, 0) AS BIGINT) AS n_removed, CAST(coalesce(n, 0) AS BIGINT) AS n_spans,
  sha256(unhex(coalesce(t, '') || substr(x, CAST(2 * coalesce(e, 0) + 1 AS BIGINT)))) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)
"""
