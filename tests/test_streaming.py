import numpy as np
from pyspark.sql import functions as F

from graphpush import queries as Q
from graphpush.graph import build as B
from graphpush.graph.store import GraphStore
from graphpush.ppr import kernel_engine
from graphpush.ppr.config import PushConfig
from graphpush.ppr.kernel import Scratch, frontier_push
from graphpush.streaming import edges as stream

SF = "/root/testdata/sf0.001"


def brute(e, eps):
    g, out = kernel_engine.collect_csr(e), {}
    scratch = Scratch(len(g))
    for i, v in enumerate(g.nodes):
        seen, p, *_ = frontier_push(g, i, 0.462, eps, scratch)
        out |= {(int(v), int(g.nodes[n])): x for n, x in zip(seen, p, strict=True) if x > 0}
    return out


def test_every_arriving_user_is_served(spark, tmp_path):
    ev = spark.read.parquet(f"{SF}/events.parquet").where("event_id < 60").withColumn("user_id", F.when(F.col("event_id") < 12, F.col("user_id")).otherwise(F.col("event_id") % 29 + 1000))
    ev.coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    users = {r[0] * 4 for r in ev.select("user_id").distinct().collect()}
    got = {(r.source, r.node): r.p for r in Q.QUERIES["stream_ppr_arrivals"](spark, str(tmp_path)).collect()}
    want = brute(B.user_succession(spark, str(tmp_path)), 1e-4)
    assert {s for s, _ in got} == users and len(users) > 29
    assert got.keys() == {k for k in want if k[0] in users} and all(abs(got[k] - want[k]) < 1e-8 for k in got)


def test_arrivals_come_in_batches_and_engines_agree(spark, tmp_path):
    store = GraphStore.build(B.user_succession(spark, SF), 2)
    B.default_queries(store.edges, 6).select("source").repartition(2).write.parquet(f"{tmp_path}/in")
    found = []
    for name, budget in (("kernel", 1 << 20), ("frames", 1)):
        roots = spark.readStream.schema("source long").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
        stream.serve(roots, store, f"{tmp_path}/{name}", PushConfig(eps=1e-3, kernel_budget_bytes=budget))
        assert len(list(tmp_path.glob(f"{name}/batch=*"))) == 2
        found.append({(r.source, r.node): r.p for r in spark.read.parquet(f"{tmp_path}/{name}").collect()})
    assert found[0].keys() == found[1].keys() and np.allclose([found[0][k] for k in found[0]], [found[1][k] for k in found[0]], atol=1e-12)
