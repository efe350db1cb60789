"""Mixing sources to target weights by Poisson replication, with DataFrame functions only.

A source of n documents that is to make up the share w of a mixture of N documents
repeats each at the mean rate N w / n. A document's count is the inverse of the
Poisson distribution of that rate at a number in [0, 1) hashed from the seed and the
doc_id, or the text where the doc_id is null; the copies are put into a global random order by a second hash.
A rate above MOST_RATE is dealt into equal parts, whose Poisson counts at numbers of
their own add up to one of the whole rate, so no rate is cut.

Defined results: documents of a null source form a source of their own; null
texts are rows like others; a rate of 0 drops a source; repeated rows draw the same
count each; an empty table gives an empty result; further columns are carried along, but for a
copy_no or order_key that the input brings, which the result's own replaces.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table

#: Terms of the distribution function beyond the mean: mean + 12 sqrt(mean) + 30.
_TAIL = (12.0, 30)
#: Largest rate of one draw: exp(-rate) and the length of the distribution function stay in bounds.
MOST_RATE = 64.0
#: Most sources whose distribution functions (at most 1.6 kB each) are broadcast; beyond it the join shuffles.
BROADCAST_SOURCES = 50_000


def hashed_unit(*parts: Column) -> Column:
    """A number in [0, 1) with 52 bits, from the md5 of the parts."""
    text = F.concat_ws("|", *[F.coalesce(p.cast("string"), F.lit("")) for p in parts])
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def identity() -> Column:
    """What the hashes know a row by: its doc_id, or the md5 of its text where that is null."""
    return F.coalesce(F.col("doc_id").cast("string"), F.md5(F.col("text").cast("binary")), F.lit(""))


def rates(docs: DataFrame, weights: dict[str, float] | None = None, temperature: float = 0.5, size: float = 1.0) -> DataFrame:
    """(source, n, rate): rates that give the target weights in a mixture of ``size`` times the rows.

    Without explicit weights a source weighs its number of rows to the power ``temperature``.
    """
    per = docs.groupBy("source").agg(F.count(F.lit(1)).alias("n"))
    if weights is None:
        # The power is rounded so that any engine gets the same rate.
        per = per.withColumn("w", F.round(F.pow(F.col("n").cast("double"), F.lit(temperature)) * 1000).cast("long"))
    else:
        per = per.withColumn("w", F.lit(0).cast("long"))
        for name, w in weights.items():
            per = per.withColumn("w", F.when(F.col("source").eqNullSafe(F.lit(name)), F.lit(round(w * 1_000_000))).otherwise(F.col("w")))
    whole = per.agg(F.sum("n").alias("all_n"), F.sum("w").alias("all_w"))
    rate = F.lit(float(size)) * F.col("all_n").cast("double") * F.col("w").cast("double") / F.col("all_w").cast("double") / F.col("n").cast("double")
    return per.crossJoin(F.broadcast(whole)).select("source", "n", rate.alias("rate"))  # one row of totals


def _cdf(rate: Column) -> Column:
    """Poisson distribution function at 0, 1, ... as an array."""
    top = F.ceil(rate + F.sqrt(rate) * _TAIL[0] + _TAIL[1]).cast("int")
    step = F.aggregate(
        F.sequence(F.lit(1), top),
        F.struct(F.exp(-rate).alias("p"), F.array(F.exp(-rate)).alias("c")),
        lambda acc, k: F.struct((acc["p"] * rate / k).alias("p"), F.concat(acc["c"], F.array(F.element_at(acc["c"], -1) + acc["p"] * rate / k)).alias("c")),
    )
    return step["c"]


def mix(docs: DataFrame, weights: dict[str, float] | None = None, seed: int = 17, temperature: float = 0.5, size: float = 1.0) -> DataFrame:
    """The mixture: every column of ``docs``, with copy_no (1..count) and order_key, in global random order."""
    rate = stored(rates(docs, weights, temperature, size), "mix-rates")
    few = rate.count() <= BROADCAST_SOURCES
    draws = F.greatest(F.ceil(F.col("rate") / MOST_RATE), F.lit(1)).cast("int")
    rate = rate.select(F.col("source").alias("of"), draws.alias("draws"), _cdf(F.col("rate") / draws).alias("cdf"))
    kept = [c for c in docs.columns if c.lower() not in ("copy_no", "order_key")]
    # The row travels as one struct, so that no column of it can clash with a working column.
    rows = docs.select(F.struct(*[docs[f"`{c}`"] for c in kept]).alias("row"), F.col("source").alias("of_row"), identity().alias("known"))
    rows = rows.join(F.broadcast(rate) if few else rate, F.col("of_row").eqNullSafe(F.col("of")))

    def drawn(v: Column) -> Column:
        return F.size(F.filter("cdf", lambda c: c <= v))

    others = F.transform(F.sequence(F.lit(1), F.col("draws") - 1), lambda i: hashed_unit(F.lit(seed), F.col("known"), i))
    rest = F.when(F.col("draws") > 1, F.aggregate(others, F.lit(0), lambda n, v: n + drawn(v))).otherwise(0)
    rows = rows.withColumn("u", hashed_unit(F.lit(seed), F.col("known")))
    rows = rows.select("row", "known", (drawn(F.col("u")) + rest).alias("n")).where("n > 0")
    rows = rows.select("row", "known", F.explode(F.sequence(F.lit(1).cast("long"), F.col("n").cast("long"))).alias("copy_no"))
    key = F.md5(F.concat_ws("|", F.lit(seed + 1).cast("string"), "known", F.col("copy_no").cast("string")).cast("binary"))
    rows = rows.select("row.*", "copy_no", key.alias("order_key"))
    # Hash partitions of random keys are a random split; sorting inside makes the order random throughout.
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(parts, "order_key").sortWithinPartitions("order_key")


def poisson_bound(rate: float) -> int:
    """Most copies that the stored distribution functions can give."""
    parts = max(1, math.ceil(rate / MOST_RATE))
    one = rate / parts
    return parts * (math.ceil(one + _TAIL[0] * math.sqrt(one) + _TAIL[1]) + 1)


def op5_poisson_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents"))


ORACLE_SQL = r"""
WITH RECURSIVE per AS (
  SELECT source, count(*) AS n, CAST(round(sqrt(CAST(count(*) AS DOUBLE)) * 1000) AS BIGINT) AS w FROM documents GROUP BY source
), whole AS (
  SELECT source, CAST((SELECT sum(n) FROM per) AS DOUBLE) * CAST(w AS DOUBLE) / CAST((SELECT sum(w) FROM per) AS DOUBLE) / CAST(n AS DOUBLE) AS rate FROM per
), r AS (
  SELECT source, greatest(CAST(ceil(rate / 64) AS BIGINT), 1) AS draws, rate / greatest(CAST(ceil(rate / 64) AS BIGINT), 1) AS rate FROM whole
), cdf AS (
  SELECT source, rate, 0 AS k, exp(-rate) AS p, exp(-rate) AS c FROM r
  UNION ALL SELECT source, rate, k + 1, p * rate / (k + 1), c + p * rate / (k + 1) FROM cdf WHERE k < ceil(rate + sqrt(rate) * 12 + 30)
), d AS (
  SELECT *, row_number() OVER () AS rid, coalesce(CAST(doc_id AS VARCHAR), md5(text), '') AS known FROM documents
), u AS (
  SELECT d.rid, d.source, CASE WHEN i = 0 THEN '17|' || known ELSE '17|' || known || '|' || CAST(i AS VARCHAR) END AS name
  FROM (SELECT d.*, unnest(range(0, r.draws)) AS i FROM d JOIN r ON r.source IS NOT DISTINCT FROM d.source) d
), x AS (
  SELECT rid, source, CAST(CAST(('0x' || substr(md5(name), 1, 13)) AS BIGINT) AS DOUBLE) / CAST(4503599627370496 AS DOUBLE) AS x FROM u
), cnt AS (
  SELECT rid, CAST(sum((SELECT count(*) FROM cdf WHERE cdf.source IS NOT DISTINCT FROM x.source AND cdf.c <= x.x)) AS BIGINT) AS m FROM x GROUP BY rid
), many AS (SELECT d.*, unnest(range(1, m + 1)) AS copy_no FROM d JOIN cnt USING (rid) WHERE m > 0)
SELECT doc_id, text, lang, source, n_chars, CAST(copy_no AS BIGINT) AS copy_no, md5('18|' || known || '|' || CAST(copy_no AS VARCHAR)) AS order_key FROM many
"""
