"""The adjacency store: core rows by address, fetched in batches for a whole frontier."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import walk_hash
from ..session import bucketed, materialize
from . import partition as P
from .shards import build_adjacency, halo


class GraphStore:
    """Assignment and adjacency of one graph, written once and used by all queries."""

    def __init__(self, assignment: DataFrame, adjacency: DataFrame, shards: int, edges: DataFrame | None = None):
        self.assignment, self.adjacency, self.shards, self.edges = assignment, adjacency, shards, edges

    @classmethod
    def build(cls, edges: DataFrame, shards: int = 2, partitioner=P.hash_partition, chunk: int = 4096) -> GraphStore:
        """Adjacency in buckets by address, assignment by node: a join with a frontier moves the frontier only."""
        edges = materialize(edges, "edges")
        assignment = bucketed(partitioner(edges, shards), "assignment", "node")
        adjacency = bucketed(build_adjacency(edges, assignment, chunk), "adjacency", "shard_id", "local_id")
        return cls(assignment, adjacency, shards, edges)

    def write(self, name: str, buckets: int) -> None:
        """The store as tables of that name, to be opened by any session of the same warehouse."""
        for what, df, keys in (("adjacency", self.adjacency, ("shard_id", "local_id")), ("assignment", self.assignment, ("node",)), ("edges", self.edges, ("src",))):
            df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(f"{name}_{what}")

    @classmethod
    def open(cls, spark: SparkSession, name: str) -> GraphStore:
        adjacency = spark.table(f"{name}_adjacency")
        k = adjacency.agg(F.max("shard_id")).first()[0]
        return cls(spark.table(f"{name}_assignment"), adjacency, (k or 0) + 1, spark.table(f"{name}_edges"))

    def write_path(self, path: str) -> None:
        self.adjacency.repartition("shard_id").sortWithinPartitions("local_id").write.mode("overwrite").partitionBy("shard_id").parquet(path)

    def neighbors(self, frontier: DataFrame, few: int | None = None) -> DataFrame:
        """Frontier rows with their compressed neighbour arrays: one join for all queries and shards.

        A frontier of ``few`` rows is broadcast, and its addresses are a filter that the sorted files are read by:
        nothing is shuffled and other row groups are skipped.
        """
        cols = ["shard_id", "local_id", "nbr_local", "nbr_shard", "nbr_w", "nbr_wdeg"]
        adjacency = self.adjacency.select(*cols)
        if few is None:
            return frontier.join(adjacency, ["shard_id", "local_id"])
        at = frontier.select("shard_id", "local_id").distinct().limit(few).collect()
        here = F.col("shard_id").isin(sorted({r[0] for r in at})) & F.col("local_id").isin(sorted({r[1] for r in at}))
        return F.broadcast(frontier).join(adjacency.where(here), ["shard_id", "local_id"])

    def exploded(self) -> DataFrame:
        """One row an arc: the uncompressed reply."""
        a = F.arrays_zip("nbr_local", "nbr_shard", "nbr_w", "nbr_wdeg")
        return self.adjacency.select("shard_id", "local_id", F.inline(a))

    def chunked(self) -> bool:
        """Whether any node has more than one row."""
        if not hasattr(self, "_chunked"):
            self._chunked = bool(self.adjacency.where("chunk > 0").limit(1).count())
        return self._chunked

    def sample_neighbor(self, at: DataFrame, step: int, seed: int, weighted: bool = False) -> DataFrame:
        """``at`` (walk_id, node) with one hashed choice of neighbour as ``nxt``; rows at dead ends go."""
        adj = self.adjacency.select("node", "chunk", "deg", "wdeg", "nbr_node", "nbr_w")
        rows = at.join(adj, "node").where(F.size("nbr_node") > 0)
        if self.chunked():
            # One chunk of a super-node wins an exponential race with its size (or weight) as the rate.
            rate = F.aggregate("nbr_w", F.lit(0.0), lambda a, w: a + w) if weighted else F.size("nbr_node")
            v = F.pmod(F.xxhash64("walk_id", F.lit(step), "chunk", F.lit(seed)), F.lit(1 << 53))
            race = -F.log((v.cast("double") + 1) / F.lit(float(1 << 53))) / rate
            best = rows.groupBy("walk_id").agg(F.min_by("chunk", race).alias("chunk"))
            rows = rows.join(best, ["walk_id", "chunk"])
        h = walk_hash(F.col("walk_id"), F.lit(step).cast("long"), seed)
        if weighted:
            # Chunks of a super-node compete by exponential races, which is a draw by weight over all of them.
            u = h.cast("double") / F.lit(2147483647.0)
            cum = F.aggregate("nbr_w", F.array(F.lit(0.0)), lambda acc, w: F.concat(acc, F.array(F.element_at(acc, -1) + w)))
            rows = rows.withColumn("cum", cum).withColumn("goal", u * F.element_at("cum", -1))
            return rows.select("walk_id", F.element_at("nbr_node", F.greatest(F.lit(1), F.least(F.size("nbr_node"), F.size(F.filter("cum", lambda c: c <= F.col("goal")))))).alias("nxt"))
        return rows.select("walk_id", F.element_at("nbr_node", (F.pmod(h, F.size("nbr_node").cast("long")) + 1).cast("int")).alias("nxt"))

    def locate(self, queries: DataFrame) -> DataFrame:
        """Queries with the address and weighted degree of their source; raises for unknown sources."""
        where = queries.join(self.assignment, queries.source == self.assignment.node, "left")
        lost = [r[0] for r in where.where("node IS NULL").select("source").limit(20).collect()]
        if lost:
            raise ValueError(f"sources not in the graph: {lost}")
        return where.join(self.degrees(), ["shard_id", "local_id"]).select("query_id", "source", "shard_id", "local_id", "wdeg", "deg")

    def degrees(self) -> DataFrame:
        """(shard_id, local_id, wdeg, deg): a node's first row has both."""
        return self.adjacency.where("chunk = 0").select("shard_id", "local_id", "wdeg", "deg")

    def stats(self) -> DataFrame:
        """Nodes, arcs, largest and mean degree, core and halo nodes of each shard."""
        own = self.adjacency.groupBy("shard_id", "node").agg(F.max("deg").alias("deg")).groupBy("shard_id")
        own = own.agg(F.count(F.lit(1)).alias("core"), F.sum("deg").alias("arcs"), F.max("deg").alias("max_deg"))
        x = self.adjacency.select("shard_id", F.explode(F.arrays_zip("nbr_shard", "nbr_local")).alias("n")).where("n.nbr_shard <> shard_id")
        out = x.distinct().groupBy("shard_id").agg(F.count(F.lit(1)).alias("halo"))
        return own.join(out, "shard_id", "left").select("shard_id", "core", F.coalesce("halo", F.lit(0)).alias("halo"), "arcs", "max_deg", (F.col("arcs") / F.col("core")).alias("mean_deg"))

    def halo(self, hops: int = 1) -> DataFrame:
        return halo(self.edges, self.assignment, hops)
