"""Graphs from ordinary tables, and operators on edge lists.

Every builder gives arcs (src BIGINT, dst BIGINT, w DOUBLE), one row an arc,
parallel edges summed. Node ids are ``key * 4 + kind``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import hash_weight, node_order
from ..schema import EDGES, expect
from ..session import materialize
from ..sources.tables import read_table

#: Vectors of a block of the nearest-neighbour search, and the least number of blocks (their pairs are its tasks).
KNN_BLOCK, KNN_SPLITS = 16_384, 4


def arcs(df: DataFrame) -> DataFrame:
    return expect(df.select(F.col("src").cast("long"), F.col("dst").cast("long"), F.col("w").cast("double")), EDGES, "edges")


def symmetrize(edges: DataFrame, combine: str = "sum") -> DataFrame:
    """Both directions of every edge; parallel arcs combined by ``sum`` or ``max``."""
    both = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    return both.groupBy("src", "dst").agg((F.sum if combine == "sum" else F.max)("w").alias("w"))


def both_ways(edges: DataFrame) -> DataFrame:
    """``symmetrize`` of edges with src < dst, each there once: no two arcs are parallel, so nothing is summed."""
    ends = F.explode(F.array(*(F.struct(F.col(a).alias("src"), F.col(b).alias("dst")) for a, b in (("src", "dst"), ("dst", "src")))))
    return edges.select(ends.alias("ends"), "w").select("ends.src", "ends.dst", "w")


def clean(edges: DataFrame, drop_loops: bool = False, min_w: float = 0.0) -> DataFrame:
    """Edges with both ends and a weight above ``min_w``; parallel ones summed."""
    ok = F.col("src").isNotNull() & F.col("dst").isNotNull() & (F.col("w") > min_w) & ~F.isnan("w")
    if drop_loops:
        ok &= F.col("src") != F.col("dst")
    return edges.where(ok).groupBy("src", "dst").agg(F.sum("w").alias("w"))


def cap_degree(edges: DataFrame, cap: int, keep: str = "heaviest") -> DataFrame:
    """At most ``cap`` out-arcs a node, the heaviest or the first by a hash; ties by dst."""
    order = F.desc("w") if keep == "heaviest" else node_order(F.col("dst"))
    w = Window.partitionBy("src").orderBy(order, "dst")
    return edges.withColumn("rn", F.row_number().over(w)).where(F.col("rn") <= cap).drop("rn")


def unweighted(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", F.lit(1.0).alias("w"))


def part_supplier(spark: SparkSession, sf_dir: str, weight: str = "hash") -> DataFrame:
    li = read_table(spark, sf_dir, "lineitem", ["l_partkey", "l_suppkey", "l_quantity"])
    e = li.groupBy((F.col("l_partkey") * 4).alias("src"), (F.col("l_suppkey") * 4 + 1).alias("dst"))
    e = e.agg(F.count(F.lit(1)).cast("double").alias("cnt"), F.sum("l_quantity").alias("qty"))
    w = hash_weight(F.col("src"), F.col("dst")) if weight == "hash" else F.col(weight)
    return arcs(symmetrize(e.select("src", "dst", w.alias("w"))))


def part_copurchase(spark: SparkSession, sf_dir: str, weight: str = "hash") -> DataFrame:
    # Dealt by order once, for the distinct rows and for their pairs.
    li = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"]).repartition("l_orderkey").distinct()
    pairs = pairs_within(li, "l_orderkey", "l_partkey")
    e = pairs.groupBy((F.col("a") * 4).alias("src"), (F.col("b") * 4).alias("dst")).agg(F.count(F.lit(1)).cast("double").alias("cnt"))
    w = hash_weight(F.col("src"), F.col("dst")) if weight == "hash" else F.col("cnt")
    return arcs(both_ways(e.select("src", "dst", w.alias("w"))))


def customer_supplier(spark: SparkSession, sf_dir: str, weight: str = "hash") -> DataFrame:
    li = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_extendedprice", "l_discount"])
    o = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    j = li.join(o, li.l_orderkey == o.o_orderkey)
    e = j.groupBy((F.col("o_custkey") * 4 + 2).alias("src"), (F.col("l_suppkey") * 4 + 1).alias("dst"))
    e = e.agg(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("revenue"))
    w = hash_weight(F.col("src"), F.col("dst")) if weight == "hash" else F.col("revenue")
    return arcs(symmetrize(e.select("src", "dst", w.alias("w"))))


def followed(events: DataFrame, *carried: str) -> DataFrame:
    """(user_id, nxt, carried...): every event but the last with the user of the next one by (ts, event_id).

    Events are ordered within their days; the last of a day is followed by the first of the next day that has any.
    """
    day = F.to_date("ts")
    order = Window.partitionBy("day").orderBy("ts", "event_id")
    x = events.withColumn("day", day).withColumn("nxt", F.lead("user_id").over(order))
    first = events.groupBy(day.alias("day")).agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first_user"))
    nxt_day = Window.orderBy("day")  # one row a day
    first = first.withColumn("following", F.lead("first_user").over(nxt_day)).select("day", "following")
    return x.join(F.broadcast(first), "day").select("user_id", F.coalesce("nxt", "following").alias("nxt"), *carried).where("nxt IS NOT NULL")


def user_succession(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directed: users of consecutive events."""
    x = followed(read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id"]))
    return arcs(x.groupBy((F.col("user_id") * 4).alias("src"), (F.col("nxt") * 4).alias("dst")).agg(F.count(F.lit(1)).cast("double").alias("w")))


def embedding_knn(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """Exact top-k by cosine, symmetrised by the larger weight: blocks of queries against blocks of vectors, then a merge of their top-k.

    Vectors go to blocks by a hash of their id and never to the driver. Null vectors and
    those of norm 0, NaN or infinity have no cosine and so no arcs; nor have vectors of different dimensions.
    """
    import numpy as np
    import pyarrow as pa

    e = F.col("embedding").cast("array<double>")
    norm = F.sqrt(F.aggregate(e, F.lit(0.0), lambda s, x: s + x * x))
    vec = read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).where(F.col("vec_id").isNotNull())
    vec = materialize(vec.select("vec_id", e.alias("x"), F.size("embedding").alias("dim")).where((norm > 0) & (norm < float("inf"))), "vectors")
    blocks = max(KNN_SPLITS, -(-vec.count() // KNN_BLOCK))
    own = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    # Columns of both sides have names of their own: a cogroup of one table with itself mixes up equal ones.
    asks = vec.select(F.col("dim").alias("d1"), F.col("vec_id").alias("id1"), F.col("x").alias("x1"), own.alias("i1"), every.alias("j1"))
    has = vec.select(F.col("dim").alias("d2"), F.col("vec_id").alias("id2"), F.col("x").alias("x2"), every.alias("i2"), own.alias("j2"))

    def matrix(t: pa.Table, name: str) -> np.ndarray:
        x = t.column(name).combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(t.num_rows, -1)
        return x / np.linalg.norm(x, axis=1, keepdims=True)

    def best(a: pa.Table, b: pa.Table) -> pa.Table:
        none = pa.table({"src": pa.array([], pa.int64()), "dst": pa.array([], pa.int64()), "w": pa.array([], pa.float64())})
        if not a.num_rows or not b.num_rows:
            return none
        ids, others = a.column("id1").to_numpy(), b.column("id2").to_numpy()
        by_id = np.argsort(others, kind="stable")
        others, x, y, out = others[by_id], matrix(a, "x1"), matrix(b, "x2")[by_id], []
        for at in range(0, len(ids), 512):
            mine = ids[at : at + 512]
            s = x[at : at + 512] @ y.T
            s[mine[:, None] == others[None, :]] = -np.inf
            r = np.round(s, 12)
            least = np.partition(r, -k, axis=1)[:, -k] if r.shape[1] > k else np.full(len(mine), -np.inf)
            # All that reach the k-th value, ties included, in order of value and id.
            row, col = np.nonzero(r >= least[:, None])
            best_first = np.lexsort((col, -r[row, col], row))
            row, col = row[best_first], col[best_first]
            first = np.arange(len(row)) - np.searchsorted(row, row) < k
            row, col = row[first], col[first]
            out.append((mine[row] * 4, others[col] * 4, s[row, col]))
        src, dst, w = (np.concatenate(c) for c in zip(*out, strict=True))
        return pa.table({"src": src[w > 0], "dst": dst[w > 0], "w": w[w > 0]})

    found = asks.groupBy("d1", "i1", "j1").cogroup(has.groupBy("d2", "i2", "j2")).applyInArrow(best, "src long, dst long, w double")
    order = Window.partitionBy("src").orderBy(F.round("w", 12).desc(), "dst")
    return arcs(symmetrize(found.withColumn("rn", F.row_number().over(order)).where(F.col("rn") <= k).drop("rn"), "max"))


def page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directed: page -> path of each distinct href; paths dangle. Two paths under one key are an error."""
    pages = read_table(spark, sf_dir, "pages", ["page_id", "html"])
    links = pages.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))).alias("path"))
    paths = links.select("path").distinct()
    # A dense rank over all names would sort them in one task; a hash of the name is an id as well.
    key = F.conv(F.substring(F.md5(F.col("path").cast("binary")), 1, 15), 16, 10).cast("long")  # 60 bits
    paths = paths.select("path", key.alias("key"))
    # The smallest and largest name of a key are one unless names collide, which must not merge nodes silently.
    apart = paths.groupBy("key").agg(F.min("path").alias("path"), F.max("path").alias("last"))
    same = F.when(F.col("path") == F.col("last"), F.col("key")).otherwise(F.raise_error(F.lit("two paths share a key")).cast("long"))
    paths = apart.select("path", same.alias("key"))
    e = links.join(paths, "path").select((F.col("page_id") * 4).alias("src"), (F.col("key") * 4 + 1).alias("dst"), F.lit(1.0).alias("w"))
    return arcs(e)


def geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    na = read_table(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"]).select((F.col("n_nationkey").cast("long") * 4 + 1).alias("src"), (F.col("n_regionkey").cast("long") * 4).alias("dst"))
    cu = read_table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]).select((F.col("c_custkey") * 4 + 2).alias("src"), (F.col("c_nationkey").cast("long") * 4 + 1).alias("dst"))
    su = read_table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]).select((F.col("s_suppkey") * 4 + 3).alias("src"), (F.col("s_nationkey").cast("long") * 4 + 1).alias("dst"))
    return arcs(symmetrize(na.union(cu).union(su).withColumn("w", F.lit(1.0))))


def doc_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with their source and language; attribute ids are ranks by name (few names, ranked from their distinct values)."""
    docs = read_table(spark, sf_dir, "documents", ["doc_id", "source", "lang"])
    out = None
    for kind, c in ((1, "source"), (2, "lang")):
        names = docs.select(c).where(F.col(c).isNotNull()).distinct().withColumn("k", F.row_number().over(Window.orderBy(c)) - 1)
        e = docs.join(F.broadcast(names), c).select((F.col("doc_id") * 4).alias("src"), (F.col("k").cast("long") * 4 + kind).alias("dst"), F.lit(1.0).alias("w"))
        out = e if out is None else out.unionByName(e)
    return arcs(symmetrize(out))


def pairs_within(df: DataFrame, group: str, item: str) -> DataFrame:
    """(group, a, b): unordered pairs of distinct items that share a group."""
    x, y = df.select(group, F.col(item).alias("a")), df.select(group, F.col(item).alias("b"))
    return x.join(y, group).where("a < b")


GRAPHS = {
    "part_supplier": part_supplier,
    "part_copurchase": part_copurchase,
    "customer_supplier": customer_supplier,
    "user_succession": user_succession,
    "embedding_knn": embedding_knn,
    "page_link": page_link,
    "geo_tree": geo_tree,
    "doc_source": doc_source,
}

#: Undirected fixtures with answers in FIXTURES.md: pairs (a, b, w); the first three are both ways.
TOYS = {
    "pair": ([(0, 1, 1.0)], True),
    "path": ([(0, 1, 1.0), (1, 2, 2.0), (2, 3, 1.0)], True),
    "star": ([(0, i, 1.0) for i in range(1, 6)], True),
    "tail": ([(0, 1, 1.0), (1, 2, 1.0), (0, 2, 1.0), (2, 3, 0.5)], True),
    "loop": ([(0, 0, 1.0), (0, 1, 1.0), (1, 0, 1.0)], False),
    "dangling": ([(0, 1, 1.0), (0, 2, 3.0)], False),
    "two_parts": ([(0, 1, 1.0), (2, 3, 1.0)], True),
    "two_shards": ([(0, 1, 0.5), (0, 2, 0.3), (1, 3, 0.2), (2, 3, 0.7), (3, 4, 0.4)], True),
}


def toy(spark: SparkSession, name: str) -> DataFrame:
    rows, both = TOYS[name]
    e = spark.createDataFrame(rows, "src long, dst long, w double")
    return arcs(symmetrize(e)) if both else arcs(e)


def weighted_degrees(edges: DataFrame) -> DataFrame:
    """(node, wdeg, deg) of every node; 0 for nodes without out-arcs."""
    ends = edges.select(F.col("src").alias("node"), "w", F.lit(1).alias("one")).unionByName(edges.select(F.col("dst").alias("node"), F.lit(0.0).alias("w"), F.lit(0).alias("one")))
    return ends.groupBy("node").agg(F.sum("w").alias("wdeg"), F.sum("one").alias("deg"))


def default_queries(edges: DataFrame, q: int) -> DataFrame:
    """(query_id, source): the first ``q`` nodes with out-arcs by a hash order."""
    nodes = edges.select(F.col("src").alias("source")).distinct()
    top = nodes.orderBy(node_order(F.col("source")), "source").limit(q)
    w = Window.orderBy(node_order(F.col("source")), "source")  # q rows
    return top.select((F.row_number().over(w) - 1).cast("long").alias("query_id"), "source")
