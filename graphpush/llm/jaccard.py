"""Exact Jaccard join of documents on word shingles, by several global token orders.

Words are maximal runs without ASCII white space after lower-casing A-Z; a
document's set is its distinct ``n``-word shingles, as 64-bit hashes (fewer words:
the whole sequence as one; none: empty). Two documents link when
100 * |A & B| >= 80 * |A | B|.

A global order of tokens puts those that a sketch of the whole corpus found
frequent last, and orders the rest by a seeded hash; each seed is another order.
Two linked sets share a token among their first n - ceil(0.8 n) + 1 under every
such order; the prefixes of two sets that need an overlap of o even share
o + 1 - ceil(0.8 n) tokens, n the larger size, because a set can miss only what
the overlap leaves, and the shorter reach of the two prefixes is whole in both. Postings of the first order are grouped by token; candidates then
have to share a prefix token under the further orders before the sets are
compared in full. Equal sets are one class from the start. A token's classes are
first compared with the smallest only; after components of those links are
known, only classes of different components that share a token are compared, so
that a group of near copies costs its size and not its square, and no link
between components is lost.

Defined results: null and empty texts, and texts of white space, have empty sets
and are alone; ties in component ids go to the smallest doc_id; repeated rows
give equal rows; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BROADCAST_IDS, Rolling, chunks, components, forest, mix64, sliced, stored, table, unused

#: Most frequent tokens that the orders put last (a fixed-size broadcast).
HOT_TOKENS = 1 << 21
#: Postings that one reduce group should hold, and partners of one document that one task compares.
BUCKET_ROWS, FAN = 600_000, 256
#: Classes under one token from which on they are compared in blocks, and classes a block.
CROWD, BLOCK = 32, 400
#: Times that crowds are formed at most.
TURNS = 3
#: Bytes of text that are split into words at once, and of a word from which on it is hashed by itself.
PIECE, LONG_WORD = 1_000_000, 64
_BLANK = re.compile(rb"[ \t-\r]")
_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0xD6E8FEB86659FD93)]


class Shingler:
    """Sets of shingle hashes of texts."""

    def __init__(self, n: int = 5):
        self.n = n
        lower = np.arange(256)
        lower[65:91] += 32
        self.rolling = Rolling()
        self.rolling.table = self.rolling.table[lower]
        self.space = np.zeros(256, bool)
        self.space[[32, 9, 10, 11, 12, 13]] = True

    def sets(self, texts: list) -> list[np.ndarray]:
        """Sorted distinct uint64 hashes of each text."""
        out: list[np.ndarray] = []
        for a, b in chunks(texts, PIECE):
            data = [(t or "").encode() for t in texts[a:b]]
            if len(data) == 1:
                out.append(self._set(np.concatenate([self._words(x)[0] for x in _parts(data[0])])))
                continue
            w, start = self._words(b" ".join(data))
            upto = np.searchsorted(start, np.cumsum([len(d) + 1 for d in data]))  # words of documents so far
            out += [self._set(x) for x in np.split(w, upto[:-1])]
        return out

    def _words(self, data: bytes) -> tuple[np.ndarray, np.ndarray]:
        """Hash and start of each word. Polynomials tell words of some bytes apart; a long one gets a hash of its own,
        as there are long strings whose polynomials agree modulo 2^64 whatever the base.
        """
        raw = np.frombuffer(data + b" ", np.uint8)
        blank = self.space[raw]
        edge = np.flatnonzero(blank[1:] != blank[:-1]) + 1
        if not blank[0]:
            edge = np.r_[0, edge]
        start, end = edge[0::2], edge[1::2]
        whole = len(start) == 1 and end[0] - start[0] >= LONG_WORD
        w = np.zeros(1, np.uint64) if whole else self.rolling.ranges(self.rolling.sums(raw), start, end)
        for i in np.flatnonzero(end - start >= LONG_WORD).tolist():
            w[i] = xxhash.xxh3_64_intdigest(data[start[i] : end[i]].lower(), seed=1)
        return w, start

    def _set(self, w: np.ndarray) -> np.ndarray:
        """Distinct shingles of a text's words."""
        k = min(self.n, len(w))
        if not k:
            return np.zeros(0, np.uint64)
        h = np.full(len(w) - k + 1, k, np.uint64)
        for j in range(k):
            h += w[j : j + len(h)] * _ODD[j % 5] * np.uint64(2 * (j // 5) + 1)
        return np.unique(mix64(h))


def _parts(data: bytes) -> Iterator[bytes]:
    """A text in parts of about PIECE bytes, cut at white space; a word longer than a part is a part of its own."""
    at = 0
    while len(data) - at > PIECE:
        m = _BLANK.search(data, at + PIECE)
        end = m.start() if m else len(data)
        if end - at > 2 * PIECE:  # a very long word stands at the end
            before = max(data.rfind(c, at, at + PIECE) for c in (b" ", b"\t", b"\n", b"\v", b"\f", b"\r"))
            if before > at:
                end = before
        yield data[at:end]
        at = end
    yield data[at:]


def need(a: int, b: int, percent: int) -> int:
    """Smallest overlap with which sets of ``a`` and ``b`` tokens link."""
    return -(-percent * (a + b) // (100 + percent))


def prefix_size(n: int, percent: int) -> int:
    return n - -(-percent * n // 100) + 1 if n else 0


def rank(tokens: np.ndarray, hot: np.ndarray, seed: int) -> np.ndarray:
    """Places under the global order of ``seed``: tokens of the sketch last, all by a seeded hash."""
    r = mix64(tokens ^ np.uint64(seed)) >> np.uint64(1)
    if len(hot):
        at = np.searchsorted(hot, tokens)
        at[at == len(hot)] = 0
        r |= (hot[at] == tokens).astype(np.uint64) << np.uint64(63)
    return r


def prefix(tokens: np.ndarray, hot: np.ndarray, seed: int, percent: int) -> np.ndarray:
    """The first tokens of a set under an order, as many as linked sets must share one of."""
    k = prefix_size(len(tokens), percent)
    return tokens[np.argpartition(rank(tokens, hot, seed), k - 1)[:k]] if 0 < k < len(tokens) else tokens[:k]


def links(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    if len(a) > len(b):
        a, b = b, a
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    same = int((b[at] == a).sum())
    return 100 * same >= percent * (len(a) + len(b) - same)


def _meet(ordered: np.ndarray, tokens: np.ndarray) -> bool:
    """Whether a sorted array has any of the tokens."""
    at = np.searchsorted(ordered, tokens)
    at[at == len(ordered)] = 0
    return bool((ordered[at] == tokens).any())


def _profile(docs: DataFrame, n: int) -> DataFrame:
    """kind 0: (doc_id, size, set hashes) of each document; kind 1: (token, count) of tokens frequent in a part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, pool, pooled = Shingler(n), [], 0
        names = ["kind", "id", "n", "h1", "h2"]

        def frequent():
            t, c = np.unique(np.concatenate(pool), return_counts=True)
            keep = c >= 4
            t, c = t[keep], c[keep]
            if len(t) > 40_000:
                top = np.argpartition(c, -40_000)[-40_000:]
                t, c = t[top], c[top]
            z = np.zeros(len(t), np.int64)
            return pa.RecordBatch.from_arrays([pa.array(z + 1), pa.array(t.view(np.int64)), pa.array(c), pa.array(z), pa.array(z)], names=names)

        for batch in sliced(batches):
            ids, rows = batch.column(0), []
            for s in shingler.sets(batch.column(1).to_pylist()):
                rows.append((len(s), int(np.bitwise_xor.reduce(mix64(s))) if len(s) else 0, int(s.sum(dtype=np.uint64)) if len(s) else 0))
                pool.append(s)
                pooled += len(s)
                if pooled > 1_500_000:
                    yield frequent()
                    pool, pooled = [], 0
            size, h1, h2 = (np.array([r[k] for r in rows], np.uint64).view(np.int64) for k in range(3))
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(rows), np.int64)), ids.cast(pa.int64()), pa.array(size), pa.array(h1), pa.array(h2)], names=names)
        if pool:
            yield frequent()

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "kind long, id long, n long, h1 long, h2 long")


def _hot(counts: DataFrame) -> np.ndarray:
    """Sorted tokens that the orders put last: as many powers of two of the count as stay within HOT_TOKENS."""
    total = counts.groupBy("id").agg(F.sum("n").alias("c")).where("c >= 16").withColumn("level", F.floor(F.log2("c")))
    level, room = 64, HOT_TOKENS
    for r in sorted(total.groupBy("level").count().collect(), reverse=True):
        room -= r["count"]
        if room < 0:
            break
        level = r["level"]
    got = total.where(F.col("level") >= level).select("id").toArrow().column("id").to_numpy()
    return np.sort(got.view(np.uint64))


def _postings(docs: DataFrame, n: int, percent: int, hot: np.ndarray, buckets: int) -> DataFrame:
    """(token, cls, n): for tokens of the first order's prefixes that two classes at least share."""
    shared_hot = docs.sparkSession.sparkContext.broadcast(hot)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Packed postings, by bucket of the token: class table and (token, index into it) arrays."""
        shingler = Shingler(n)

        def packed(cls, sizes, toks, owner):
            t, o = np.concatenate(toks), np.concatenate(owner)
            part = (mix64(t) % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(part, kind="stable")
            t, o, part = t[order], o[order], part[order]
            cut = np.flatnonzero(np.diff(part)) + 1
            c, s = np.array(cls, np.uint64), np.array(sizes, np.int64)
            ks, blobs = part[np.r_[0, cut]], []
            for tt, oo in zip(np.split(t, cut), np.split(o, cut), strict=True):
                used, idx = np.unique(oo, return_inverse=True)
                blobs.append(b"".join((np.int64(len(used)).tobytes(), c[used].tobytes(), s[used].tobytes(), tt.tobytes(), idx.astype(np.int32).tobytes())))
            return pa.RecordBatch.from_arrays([pa.array(ks), pa.array(blobs, pa.binary())], names=["bucket", "blob"])

        cls, sizes, toks, owner, count, seen = [], [], [], [], 0, set()
        for batch in sliced(batches):
            for s in shingler.sets(batch.column(0).to_pylist()):
                if not len(s):
                    continue
                key = int(np.bitwise_xor.reduce(mix64(s)))
                if key in seen:
                    continue
                seen.add(key)
                p = prefix(s, shared_hot.value, 1, percent)
                owner.append(np.full(len(p), len(cls), np.int64))
                cls.append(key)
                sizes.append(len(s))
                toks.append(p)
                count += len(p)
                if count > 400_000:
                    yield packed(cls, sizes, toks, owner)
                    cls, sizes, toks, owner, count, seen = [], [], [], [], 0, set()
        if cls:
            yield packed(cls, sizes, toks, owner)

    def group(batch: pa.Table) -> pa.Table:
        toks, cls, sizes = [], [], []
        for blob in batch.column("blob").to_pylist():
            k = int(np.frombuffer(blob, np.int64, 1)[0])
            c, s = np.frombuffer(blob, np.uint64, k, 8), np.frombuffer(blob, np.int64, k, 8 + 8 * k)
            m = (len(blob) - 8 - 16 * k) // 12
            idx = np.frombuffer(blob, np.int32, m, 8 + 16 * k + 8 * m)
            toks.append(np.frombuffer(blob, np.uint64, m, 8 + 16 * k))
            cls.append(c[idx])
            sizes.append(s[idx])
        t, c, s = np.concatenate(toks), np.concatenate(cls), np.concatenate(sizes)
        order = np.lexsort((c, t))
        t, c, s = t[order], c[order], s[order]
        new = np.r_[True, (t[1:] != t[:-1]) | (c[1:] != c[:-1])]  # one posting a token and class
        t, c, s = t[new], c[new], s[new]
        first = np.r_[True, t[1:] != t[:-1]]
        count = np.diff(np.r_[np.flatnonzero(first), len(t)])
        keep = np.repeat(count > 1, count)
        return pa.table({"token": t[keep].view(np.int64), "cls": c[keep].view(np.int64), "n": s[keep]})

    return docs.select("text").mapInArrow(emit, "bucket long, blob binary").groupBy("bucket").applyInArrow(group, "token long, cls long, n long")


def _texts(ids: DataFrame, docs: DataFrame) -> DataFrame:
    """(id, text) of the documents with these ids; the ids are broadcast only where they are few."""
    ids = stored(ids.distinct(), "jaccard-ids")
    small = ids.count() <= BROADCAST_IDS
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(F.broadcast(ids) if small else ids, "id", "left_semi")
    return stored(texts.dropDuplicates(["id"]), "jaccard-texts")


def overlaps(sets: list[np.ndarray]) -> np.ndarray:
    """Matrix of intersection sizes."""
    m = len(sets)
    out = np.zeros((m, m), np.float32)
    owner = np.repeat(np.arange(m), [len(s) for s in sets])
    _, idx, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    keep = count[idx] > 1
    column = np.cumsum(count > 1) - 1
    owner, idx = owner[keep], column[idx[keep]]
    order = np.argsort(idx, kind="stable")
    owner, idx = owner[order], idx[order]
    width = 4096
    for lo in range(0, int((count > 1).sum()), width):
        i, j = np.searchsorted(idx, [lo, lo + width])
        x = np.zeros((m, width), np.float32)
        x[owner[i:j], idx[i:j] - lo] = 1
        out += x @ x.T
    np.fill_diagonal(out, [len(s) for s in sets])
    return out


def _crowds(named: DataFrame, label: DataFrame, docs: DataFrame, n_: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """Candidate pairs (a, b) within the crowds, and links that span the components of dense blocks.

    All pairs of a block are compared by their common prefix tokens. A block in which many pairs pass is dense:
    its texts are compared in full, and it sends out a spanning forest instead of its pairs.
    """
    rows = named.join(label, "rep").groupBy("label", "rep").agg(F.first("n").alias("n"), F.first("comp").alias("comp"), F.collect_list("token").alias("tokens"))
    parts = label.groupBy("label").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("nb"))
    rows = rows.join(parts, "label").withColumn("own", F.pmod(F.xxhash64("rep"), "nb").cast("int"))
    rows = rows.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    rows = rows.select("label", F.least("own", "o").alias("i"), F.greatest("own", "o").alias("j"), "rep", "n", "comp", "tokens")

    def count(group: pa.Table) -> pa.Table:
        rep, n, comp = (group.column(c).to_numpy() for c in ("rep", "n", "comp"))
        sets = [np.array(t, np.int64) for t in group.column("tokens").to_pylist()]
        small, big = np.minimum(n[:, None], n[None, :]), np.maximum(n[:, None], n[None, :])
        least = -(-percent * (small + big) // (100 + percent)) + 1 + (-percent * big // 100)
        ok = (overlaps(sets) >= least) & (100 * small >= percent * big) & (comp[:, None] != comp[None, :])
        x, y = np.nonzero(np.triu(ok, 1))
        dense = len(x) > 4 * len(rep)
        a, b = (rep[:1], rep[:1]) if dense else (np.minimum(rep[x], rep[y]), np.maximum(rep[x], rep[y]))
        where = [np.full(len(a), group.column(c)[0].as_py()) for c in ("label", "i", "j")]
        return pa.table({"a": a, "b": b, "label": where[0], "i": where[1].astype(np.int32), "j": where[2].astype(np.int32), "dense": np.full(len(a), dense)})

    found = stored(rows.groupBy("label", "i", "j").applyInArrow(count, "a long, b long, label long, i int, j int, dense boolean"), "jaccard-inside")
    full = stored(rows.select("label", "i", "j", "rep").join(found.where("dense").select("label", "i", "j"), ["label", "i", "j"], "left_semi"), "jaccard-dense")
    texts = _texts(full.select(F.col("rep").alias("id")), docs)

    def compare(group: pa.Table) -> pa.Table:
        sets = Shingler(n_).sets(group.column("text").to_pylist())
        rep, size = group.column("rep").to_numpy(), np.array([len(s) for s in sets], np.float32)
        same = overlaps(sets)
        lab = forest(100 * same >= percent * (size[:, None] + size[None, :] - same))
        moved = lab != np.arange(len(lab))
        return pa.table({"a": rep[lab[moved]], "b": rep[moved]})

    spanning = full.join(texts, full.rep == texts.id).select("label", "i", "j", "rep", "text").groupBy("label", "i", "j").applyInArrow(compare, "a long, b long")
    return found.where("NOT dense").select("a", "b"), stored(spanning, "jaccard-links")


def _verified(pairs: DataFrame, docs: DataFrame, n: int, percent: int, hot: np.ndarray, orders: int) -> DataFrame:
    """Those of ``pairs`` (a, b: doc_id of class representatives) that link."""
    spark = pairs.sparkSession
    shared_hot = spark.sparkContext.broadcast(hot)
    pairs = pairs.withColumn("part", F.pmod(F.xxhash64("b"), F.lit(1 << 20)))
    fans = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / FAN).alias("parts"))
    texts = _texts(pairs.select(F.col("a").alias("id")).union(pairs.select("b")), docs)
    pairs = pairs.join(fans, "a").select("a", "b", F.pmod("part", "parts").alias("part"))
    left = fans.select("a", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"))
    left = left.join(texts, left.a == texts.id).select("a", "part", F.lit(None).cast("long").alias("b"), "text")
    right = pairs.join(texts, pairs.b == texts.id).select("a", "part", "b", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, at, mine, heads = Shingler(n), None, None, []
        for batch in sliced(batches):
            out_a, out_b = [], []
            a_, part_, b_, texts = (batch.column(i).to_pylist() for i in range(4))
            for i, j in chunks(texts, 1_000_000):
                for a, part, b, own in zip(a_[i:j], part_[i:j], b_[i:j], shingler.sets(texts[i:j]), strict=True):
                    if b is None:
                        at, mine = (a, part), own
                        heads = [np.sort(prefix(mine, shared_hot.value, k, percent)) for k in range(2, orders + 1)]
                        continue
                    if at != (a, part) or min(len(mine), len(own)) < need(len(mine), len(own), percent):
                        continue
                    if all(_meet(h, prefix(own, shared_hot.value, k, percent)) for k, h in enumerate(heads, 2)) and links(mine, own, percent):
                        out_a.append(a)
                        out_b.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], names=["a", "b"])

    rows = left.union(right).repartition(F.col("a"), F.col("part")).sortWithinPartitions("a", "part", F.col("b").asc_nulls_first())
    return rows.mapInArrow(run, "a long, b long")


def join(docs: DataFrame, n: int = 5, percent: int = 80, orders: int = 3) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every document."""
    profile = stored(_profile(docs, n), "jaccard-profile")
    meta = profile.where("kind = 0").select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), "h1", "h2")
    hot = _hot(profile.where("kind = 1"))
    classes = meta.where("n_shingles > 0").groupBy("h1", "h2", "n_shingles").agg(F.min("doc_id").alias("rep"))
    classes = stored(classes, "jaccard-classes")
    total = meta.agg(F.sum("n_shingles")).first()[0] or 0
    buckets = max(1, int(total * (100 - percent) / 100 // BUCKET_ROWS) + 1)
    posted = _postings(docs, n, percent, hot, buckets)
    reps = classes.select(F.col("h1").alias("cls"), F.col("n_shingles").alias("n"), "rep").groupBy("cls", "n").agg(F.min("rep").alias("rep"))
    posted = stored(posted.join(reps, ["cls", "n"]).select("token", "n", "rep"), "jaccard-postings")

    near = lambda x, y: (F.col(f"{x}.n") * percent <= F.col(f"{y}.n") * 100) & (F.col(f"{y}.n") * percent <= F.col(f"{x}.n") * 100)

    def candidates(joined: DataFrame, share: int) -> DataFrame:
        """(a, b) with enough common prefix tokens; ``share`` 1 is exact where all of a pair's tokens were joined."""
        small, big = F.least("x.n", "y.n"), F.greatest("x.n", "y.n")
        least_ = F.ceil(percent * (small + big) / (100 + percent)) + 1 - F.ceil(percent * big / 100)
        per = joined.groupBy(F.least("x.rep", "y.rep").alias("a"), F.greatest("x.rep", "y.rep").alias("b")).agg(F.count(F.lit(1)).alias("m"), F.first(least_).alias("least"))
        return per.where(F.col("m") * share >= F.col("least")).select("a", "b")

    # A token's smallest class against the others.
    star = posted.groupBy("token").agg(F.min(F.struct("n", "rep")).alias("m")).select("token", "m.n", "m.rep")
    x, y = posted.alias("x"), star.alias("y")
    stars = x.join(y, (F.col("x.token") == F.col("y.token")) & (F.col("x.rep") != F.col("y.rep")) & near("x", "y"))
    tested = stored(candidates(stars, 3), "jaccard-stars")
    linked = stored(_verified(tested, docs, n, percent, hot, orders), "jaccard-links")
    comps = components(linked, "a", "b")

    # Classes of different components under one token. While that means many pairs, those that have the same most
    # frequent token (a crowd) are compared in blocks, which settles all pairs within a crowd.
    named = posted.join(comps, posted.rep == comps.node, "left").select("token", "n", "rep", F.coalesce("component", "rep").alias("comp"))
    crowds, rest, before = [], None, None
    for turn in range(TURNS + 1):
        marks = ["comp", *crowds]
        sizes = named.groupBy("token").agg(F.count(F.lit(1)).alias("k"), *[f(c).alias(f"{g}_{c}") for c in marks for g, f in (("lo", F.min), ("hi", F.max))])
        sizes = sizes.where(" AND ".join(f"lo_{c} <> hi_{c}" for c in marks)).select("token", "k")
        named = stored(named.join(sizes, "token"), "jaccard-open")
        rows, most = named.count(), None
        for c in marks:
            per = named.groupBy("token", c).agg(F.count(F.lit(1)).cast("double").alias("k")).groupBy("token")
            cross = per.agg((F.sum("k") * F.sum("k") - F.sum(F.col("k") * F.col("k"))).alias("c")).agg(F.sum("c")).first()[0] or 0
            most = cross if most is None else min(most, cross)
        if turn == TURNS or most / 2 <= 4 * rows or before is not None and most > 0.7 * before:
            break  # few pairs, or crowds no longer help
        before = most
        label = named.where(F.col("k") >= CROWD).groupBy("rep").agg(F.max(F.struct("k", "token")).alias("g")).select("rep", F.col("g.token").alias("label"))
        label = stored(label, "jaccard-crowds")
        inside, spanning = _crowds(named, label, docs, n, percent)
        linked = linked.union(spanning)
        rest = inside if rest is None else rest.union(inside)
        crowds.append(f"crowd{turn}")
        comps = components(linked, "a", "b")
        named = named.drop("k", "comp").join(comps, named.rep == comps.node, "left").drop("node").withColumn("comp", F.coalesce("component", "rep")).drop("component")
        named = named.join(label, "rep", "left").withColumn(crowds[-1], F.coalesce("label", "rep")).drop("label")

    # What is left: pairs under one token that are neither in one component, nor in one crowd, nor tested.
    x, y = named.alias("x"), named.alias("y")
    apart = (F.col("x.token") == F.col("y.token")) & (F.col("x.comp") < F.col("y.comp"))
    for c in crowds:
        apart &= F.col(f"x.{c}") != F.col(f"y.{c}")
    outside = candidates(x.join(y, apart & near("x", "y")), 1)
    rest = (outside if rest is None else outside.union(rest)).distinct().join(tested, ["a", "b"], "left_anti")
    linked = linked.union(stored(_verified(stored(rest, "jaccard-rest"), docs, n, percent, hot, orders), "jaccard-links"))
    comps = components(linked, "a", "b")

    out = meta.join(classes, ["h1", "h2", "n_shingles"], "left")
    out = out.join(comps, out.rep == comps.node, "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component", "rep", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with the smallest doc_id of each component; rows without a doc_id stay."""
    name = unused(docs, "gone")[0]
    gone = join(docs.where(F.col("doc_id").isNotNull()), n, percent).where("doc_id <> component_id").select(F.col("doc_id").alias(name))
    return docs.join(gone, docs.doc_id == F.col(name), "left_anti")


def op2_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(table(spark, sf_dir, "documents", "doc_id", "text"))


ORACLE_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents
), pos AS (
  SELECT doc_id, ws, least(len(ws), 5) AS k, unnest(range(1, len(ws) - least(len(ws), 5) + 2)) AS p FROM w WHERE len(ws) > 0
), s AS (SELECT DISTINCT doc_id, array_to_string(list_slice(ws, p, p + k - 1), ' ') AS t FROM pos),
n AS (SELECT doc_id, count(*) AS c FROM s GROUP BY doc_id),
inter AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.t = y.t AND x.doc_id < y.doc_id GROUP BY 1, 2),
link AS (
  SELECT a, b FROM inter JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * inter.c >= 80 * (na.c + nb.c - inter.c)
), e AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT reach.a, e.b FROM reach JOIN e ON reach.b = e.a),
comp AS (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY a)
SELECT d.doc_id, CAST(coalesce(n.c, 0) AS BIGINT) AS n_shingles, comp.component_id FROM documents d LEFT JOIN n USING (doc_id) JOIN comp USING (doc_id)
"""
