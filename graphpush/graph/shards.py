"""Halo nodes and the compressed-row adjacency."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .build import weighted_degrees


def halo(edges: DataFrame, assignment: DataFrame, hops: int = 1) -> DataFrame:
    """(shard_id, node, hop): nodes within ``hops`` arcs of a shard's core, outside it."""
    core = assignment.select("shard_id", "node")
    seen, ring, out = core, core, None
    for hop in range(1, hops + 1):
        nxt = ring.join(edges, ring.node == edges.src).select("shard_id", F.col("dst").alias("node")).distinct()
        ring = nxt.join(seen, ["shard_id", "node"], "left_anti")
        seen = seen.union(ring)
        step = ring.withColumn("hop", F.lit(hop))
        out = step if out is None else out.unionByName(step)
    return out


def build_adjacency(edges: DataFrame, assignment: DataFrame, chunk: int = 4096, degrees: DataFrame | None = None) -> DataFrame:
    """One row a core node and chunk of at most ``chunk`` neighbours, in order of the neighbour's id.

    The neighbour's address and weighted degree travel with the arc, so that a
    traversal never looks up global ids or degrees. Nodes without arcs keep a row.
    """
    deg = weighted_degrees(edges) if degrees is None else degrees
    info = assignment.join(deg, "node", "left").select("node", "shard_id", "local_id", F.coalesce("wdeg", F.lit(0.0)).alias("wdeg"), F.coalesce("deg", F.lit(0)).cast("long").alias("deg"))
    nbr = info.select(F.col("node").alias("dst"), F.col("shard_id").alias("ns"), F.col("local_id").alias("nl"), F.col("wdeg").alias("nd"))
    arcs = edges.join(nbr, "dst").select(F.col("src").alias("node"), F.struct(F.col("dst").alias("n"), "nl", "ns", "w", "nd").alias("x"))
    # A super-node's arcs are dealt to pieces by hash before they are gathered, so no group is larger than its piece.
    pieces = deg.select("node", F.ceil(F.col("deg") / chunk).cast("int").alias("n_chunks"))
    big = arcs.join(pieces, "node").withColumn("chunk", F.when(F.col("n_chunks") > 1, F.pmod(F.xxhash64("x.n"), F.col("n_chunks")).cast("int")).otherwise(0))
    # Every node has a row for piece 0, if an empty one.
    big = big.select("node", "chunk", "x").unionByName(info.select("node", F.lit(0).alias("chunk"), F.lit(None).cast(big.schema["x"].dataType).alias("x")))
    rows = big.groupBy("node", "chunk").agg(F.sort_array(F.collect_list("x")).alias("xs"))
    out = info.join(rows, "node")
    xs = F.col("xs")
    return out.select(
        "shard_id", "local_id", "node", "chunk", "wdeg", "deg",
        xs["n"].alias("nbr_node"), xs["nl"].alias("nbr_local"), xs["ns"].alias("nbr_shard"), xs["w"].alias("nbr_w"), xs["nd"].alias("nbr_wdeg"),
    )
