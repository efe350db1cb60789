from pyspark.sql import functions as F

from graphpush.graph import build as B
from graphpush.graph import partition as P
from graphpush.measure import accuracy as A


def test_leaves_of_hubs_contract(spark):
    """Four stars of 300 leaves, joined at their hubs: before, one leaf a star and level, and then an error for the rest."""
    leaf = spark.range(1200).select((F.col("id") % 4).alias("a"), (F.col("id") + 10).alias("b"))
    hubs = spark.createDataFrame([(0, 1), (1, 2), (2, 3)], "a long, b long")
    e = B.arcs(B.symmetrize(leaf.union(hubs).select(F.col("a").alias("src"), F.col("b").alias("dst"), F.lit(1.0).alias("w"))))
    cut = P.multilevel_min_cut(e, 4, coarse=20)
    q = A.partition_quality(e, cut).first()
    assert q.nodes == 1204 and q.shards == 4 and q.balance <= 1.2
    assert q.cut_ratio < A.partition_quality(e, P.hash_partition(e, 4)).first().cut_ratio / 2
