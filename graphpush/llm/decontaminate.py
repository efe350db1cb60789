"""Benchmark decontamination with DataFrame functions only.

Words are maximal runs of letters, digits and non-ASCII characters after
lower-casing A-Z. A benchmark item gives the windows of ``n`` consecutive words;
an item of fewer words (not none) is one window. Words are hashed once; the hash of
the word hashes at every document position, for all window lengths in one scan, is
looked up in the broadcast set of window hashes. What is found (documents, positions, hashes;
never texts) is then compared with the windows word by word in the texts of
those documents.

Defined results: a null or empty text has no words and no hits; null items and
items without words give no window; repeated documents and repeated items give
the same answer each; extra columns pass through ``remove_*`` untouched; an empty
benchmark hits nothing.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BROADCAST_IDS, stored, table, unused

#: Most bytes of window hashes that are broadcast, and bytes that one of them takes in a hash table; beyond it the join shuffles hashes.
BROADCAST_BYTES, KEY_BYTES = 96 << 20, 48

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_BREAK = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    """Array of normalised words; empty for null."""
    split = F.split(F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER), _BREAK)
    return F.array_remove(split, "")


def word_hashes(ws: Column) -> Column:
    return F.transform(ws, lambda w: F.xxhash64(w))


def _keys(hashes: Column, n: Column | int) -> Column:
    """Hash of the ``n`` words from each position on; none where there are fewer."""
    n = F.lit(n) if isinstance(n, int) else n
    keys = F.transform(F.sequence(F.lit(1), F.size(hashes) - n + 1), lambda i: F.xxhash64(F.slice(hashes, i, n)))
    return F.when(F.size(hashes) >= n, keys).otherwise(F.array().cast("array<bigint>"))


def benchmark_windows(items: DataFrame, n: int = 10, item_id: str = "item_id", text: str = "text") -> DataFrame:
    """(item_id, len, w, window): each item's distinct windows with their hash."""
    w = items.select(F.col(item_id).alias("item_id"), words(F.col(text)).alias("ws")).where(F.size("ws") > 0)
    w = w.withColumn("len", F.least(F.size("ws"), F.lit(n)))
    w = w.select("item_id", "ws", "len", F.posexplode(_keys(word_hashes(F.col("ws")), F.col("len"))).alias("at", "w"))
    return w.select("item_id", "len", "w", F.concat_ws(" ", F.slice("ws", F.col("at") + 1, F.col("len"))).alias("window")).distinct()


def hits(docs: DataFrame, items: DataFrame, n: int = 10, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id") -> DataFrame:
    """(doc_id, text_key, at, len, item_id): every verified occurrence of a window; ``at`` counts words from 1."""
    windows = stored(benchmark_windows(items, n, item_id), "windows")
    keys = windows.select("len", "w").distinct()
    per_length = {r[0]: r[1] for r in keys.groupBy("len").count().collect()}  # n rows at most
    base = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(F.col(text)).alias("text_key"), F.col(text).alias("text"))
    if not per_length:
        none = F.lit(0).cast(items.schema[item_id].dataType).alias("item_id")
        return base.where(F.lit(False)).select("doc_id", "text_key", F.lit(0).alias("at"), F.lit(0).alias("len"), none)
    few = sum(per_length.values()) * KEY_BYTES <= BROADCAST_BYTES
    hashed = base.select("doc_id", "text_key", word_hashes(words(F.col("text"))).alias("hs"))
    at = None
    lengths = sorted(per_length)
    if len(lengths) == 1:
        at = hashed.select("doc_id", "text_key", F.lit(lengths[0]).alias("len"), F.posexplode(_keys(F.col("hs"), lengths[0])).alias("i", "w"))
    else:
        # All lengths in one array: the split texts are gone through once.
        every = F.array(*[F.struct(F.lit(m).alias("len"), _keys(F.col("hs"), m).alias("ks")) for m in lengths])
        at = hashed.select("doc_id", "text_key", F.explode(every).alias("x"))
        at = at.select("doc_id", "text_key", F.col("x.len").alias("len"), F.posexplode("x.ks").alias("i", "w"))
    met = at.join(F.broadcast(keys) if few else keys, ["len", "w"]).select("doc_id", "text_key", "len", "w", (F.col("i") + 1).alias("at"))
    met = stored(met, "window-hits")
    # The words at the places found, from the texts of those documents alone.
    where = met.select("doc_id", "text_key").distinct()
    where = F.broadcast(where) if where.count() <= BROADCAST_IDS else where
    same = base.doc_id.eqNullSafe(where.doc_id) & (base.text_key == where.text_key)
    texts = base.join(where, same, "left_semi").dropDuplicates(["doc_id", "text_key"]).select(F.col("doc_id").alias("d"), F.col("text_key").alias("k"), words(F.col("text")).alias("ws"))
    places = met.distinct().groupBy("doc_id", "text_key").agg(F.collect_list(F.struct("len", "w", "at")).alias("xs"))  # a document's own places
    read = places.join(texts, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("text_key") == F.col("k")))
    read = read.select("doc_id", "text_key", F.inline(F.transform("xs", lambda x: F.struct(x["len"].alias("len"), x["w"].alias("w"), x["at"].alias("at"), F.concat_ws(" ", F.slice(F.col("ws"), x["at"], x["len"])).alias("here")))))
    named = windows.withColumnRenamed("window", "here")
    return read.join(F.broadcast(named) if few and _small(windows) else named, ["len", "w", "here"]).select("doc_id", "text_key", "at", "len", "item_id")


def _small(windows: DataFrame) -> bool:
    """Whether the windows with their words stay within the bytes of a broadcast."""
    size = windows.agg(F.sum(F.octet_length("window") + KEY_BYTES + 40)).first()[0]
    return (size or 0) <= BROADCAST_BYTES


def report(docs: DataFrame, items: DataFrame, n: int = 10) -> DataFrame:
    """One row per document: n_words, n_hit, n_items, items_sha256, contaminated."""
    # One aggregation, so that the scan for hits runs once; both sets are bounded by the document's own words and items.
    per = hits(docs, items, n).groupBy("doc_id", "text_key").agg(F.collect_set(F.struct("at", "len")).alias("spans"), F.collect_set(F.col("item_id").cast("string")).alias("ids"))
    covered = F.array_distinct(F.flatten(F.transform("spans", lambda s: F.sequence(s["at"], s["at"] + s["len"] - 1))))
    per = per.select(F.col("doc_id").alias("d"), F.col("text_key").alias("k"), F.size(covered).alias("n_hit"), "ids")
    base = docs.select("doc_id", F.xxhash64("text").alias("text_key"), F.size(words(F.col("text"))).cast("long").alias("n_words"))
    ids = F.coalesce("ids", F.array().cast("array<string>"))
    return base.join(per, base.doc_id.eqNullSafe(per.d) & (base.text_key == per.k), "left").select(
        "doc_id",
        "n_words",
        F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"),
        F.size(ids).cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", F.sort_array(ids)), 256).alias("items_sha256"),
        (F.coalesce("n_hit", F.lit(0)) > 0).alias("contaminated"),
    )


def remove_documents(docs: DataFrame, items: DataFrame, n: int = 10, min_hit: int = 1) -> DataFrame:
    """``docs`` without those in which at least ``min_hit`` words are hit."""
    found = hits(docs, items, n)
    places = found.select("doc_id", "text_key", F.explode(F.sequence("at", F.col("at") + F.col("len") - 1)).alias("p")).distinct()
    bad = places.groupBy("doc_id", "text_key").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") >= min_hit)
    d, k = unused(docs, "d", "k")
    bad = bad.select(F.col("doc_id").alias(d), F.col("text_key").alias(k))
    return docs.join(bad, docs.doc_id.eqNullSafe(F.col(d)) & (F.xxhash64(docs.text) == F.col(k)), "left_anti")


def remove_spans(docs: DataFrame, items: DataFrame, n: int = 10) -> DataFrame:
    """``docs`` with hit words, and the separators between two hit words, cut out of the text."""
    found = hits(docs, items, n)
    d, k, p = unused(docs, "d", "k", "p")
    places = found.select("doc_id", "text_key", F.explode(F.sequence("at", F.col("at") + F.col("len") - 1)).alias(p))
    per = places.groupBy("doc_id", "text_key").agg(F.collect_set(p).alias(p)).select(F.col("doc_id").alias(d), F.col("text_key").alias(k), p)
    joined = docs.join(per, docs.doc_id.eqNullSafe(F.col(d)) & (F.xxhash64(docs.text) == F.col(k)), "left")
    # A leading separator makes piece i of ``gaps`` the one before word i.
    kept = F.filter(
        F.transform(F.regexp_extract_all(F.col("text"), F.lit(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*"), F.lit(0)), lambda w, i: F.when(~F.array_contains(p, i + 1), w)),
        lambda w: w.isNotNull(),
    )
    lead = F.regexp_extract("text", r"^[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*", 0)
    text = F.when(F.col(p).isNull(), F.col("text")).otherwise(F.concat(lead, F.array_join(kept, "")))
    return joined.select(*[text.alias("text") if c == "text" else docs[f"`{c}`"] for c in docs.columns])


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text"))


ORACLE_SQL = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[a-z0-9\x{80}-\x{10FFFF}]+') AS ws FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[a-z0-9\x{80}-\x{10FFFF}]+') AS ws FROM benchmark
), bw AS (
  SELECT item_id, len(ws) AS n, least(len(ws), 10) AS m, ws, unnest(range(1, len(ws) - least(len(ws), 10) + 2)) AS pos FROM b WHERE len(ws) > 0
), win AS (
  SELECT DISTINCT item_id, m, array_to_string(list_slice(ws, pos, pos + m - 1), ' ') AS w FROM bw
), sizes AS (SELECT DISTINCT m FROM win),
dw AS (
  SELECT doc_id, m, ws, unnest(range(1, len(ws) - m + 2)) AS pos FROM d, sizes WHERE len(ws) >= m
), hit AS (
  SELECT doc_id, item_id, pos, dw.m FROM (SELECT doc_id, m, pos, array_to_string(list_slice(ws, pos, pos + m - 1), ' ') AS w FROM dw) dw JOIN win ON dw.w = win.w AND dw.m = win.m
), places AS (
  SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(pos, pos + m)) AS p FROM hit) GROUP BY doc_id
), named AS (
  SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM hit) GROUP BY doc_id
)
SELECT d.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN places USING (doc_id) LEFT JOIN named USING (doc_id)
"""
