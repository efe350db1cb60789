import numpy as np
import pytest
from pyspark.sql import functions as F

from graphpush import workloads
from graphpush.graph import build as B
from graphpush.graph.store import GraphStore
from graphpush.ppr import kernel_engine
from graphpush.ppr.config import PushConfig
from graphpush.ppr.kernel import solve
from graphpush.ppr.push import forward_push
from graphpush.ppr.refresh import changed_shares, refresh
from graphpush.sources.graphgen import KINDS, GraphDataSource
from graphpush.sources.tables import generate

SF = "/root/testdata/sf0.001"


def test_refresh_reaches_the_new_graph(spark):
    e = B.part_supplier(spark, SF)
    q, eps = B.default_queries(e, 2), 1e-4
    before = forward_push(GraphStore.build(e, 2), q, PushConfig(eps=eps))
    pair = before.store.edges.orderBy("src", "dst").first()
    ends = F.col("src").isin(pair.src, pair.dst) & F.col("dst").isin(pair.src, pair.dst)
    new = before.store.edges.withColumn("w", F.when(ends, F.lit(25.0)).otherwise(F.col("w")))
    store = GraphStore.build(new, 3)
    after = refresh(before, store)
    g = kernel_engine.collect_csr(new)
    exact = solve(g, np.searchsorted(g.nodes, [r.source for r in q.orderBy("query_id").collect()]), 0.462)
    p = np.zeros_like(exact)
    for r in after.estimates().collect():
        p[r.query_id, np.searchsorted(g.nodes, r.node)] = r.p
    assert (np.abs(exact - p) <= eps * g.wdeg + 1e-9).all()
    assert len(refresh(before, before.store).steps) == 0
    assert changed_shares(e, e).count() == 0
    with pytest.raises(ValueError):
        refresh(before, GraphStore.build(B.toy(spark, "pair"), 1))


@pytest.mark.parametrize("kind", KINDS)
def test_data_source_draws_the_generated_graph(spark, kind):
    spark.dataSource.register(GraphDataSource)
    got = spark.read.format("graphgen").options(kind=kind, n="40", seed="3").load().distinct()
    want = generate(spark, kind, 40, 3).where("src < dst")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_workloads_run(spark):
    cfg = PushConfig(eps=1e-2)
    r = workloads.run("w04_shard_scaling", spark, SF, queries=2, shards=(1, 2), cfg=cfg).orderBy("shards").collect()
    assert r[0].remote_ratio == r[0].cut_ratio == 0 and r[1].cut_ratio > 0.3
    assert [x.tasks for x in workloads.run("w06_weak_scaling", spark, SF, tasks=(1, 2), queries=2, cfg=cfg).orderBy("tasks").collect()] == [1, 2]
    w = {(x.engine, x.phase): x.seconds for x in workloads.run("w07_phases", spark, SF, queries=1, dense_queries=1, cfg=cfg).collect()}
    assert abs(w["sparse", "total"] - sum(w["sparse", k] for k in ("local_fetch", "remote_fetch", "push"))) < 1e-6
    assert all(1.3 < x.expansion < 1.34 for x in workloads.run("w10_shard_memory", spark, SF, graphs=("part_supplier",)).collect())


def test_ladder_needs_fewer_requests(spark):
    for x in workloads.run("w08_fetch_ladder", spark, SF, queries=2, cfg_eps=1e-2).collect():
        assert x.batched_requests <= x.node_requests and x.pushes > 0


def test_accuracy_reaches_the_published_share(spark):
    from graphpush.queries import QUERIES

    rows = QUERIES["w02_accuracy"](spark, SF).collect()
    assert len(rows) == 2 and all(r.queries == 16 and r.mean_overlap >= 0.97 for r in rows)


def test_measures_move_as_reported(spark):
    from graphpush.queries import QUERIES

    rows = sorted(QUERIES["w03_eps_sweep"](spark, SF).collect(), key=lambda r: -r.eps)
    assert [r.overlap for r in rows] == sorted(r.overlap for r in rows) and rows[3].overlap >= 0.97
    assert [r.pushes for r in rows] == sorted(r.pushes for r in rows) and [r.max_error for r in rows] == sorted((r.max_error for r in rows), reverse=True)
    ring = [r.touched for r in QUERIES["w15_locality"](spark, SF).collect() if r.graph == "ring"]
    assert len(ring) == 3 and max(ring) < 30  # of 1,000 to 100,000 nodes
    halo = sorted(QUERIES["w16_halo_width"](spark, SF).collect(), key=lambda r: r.hops)
    assert halo[0].remote_degrees > 0 == halo[1].remote_degrees and halo[2].remote < halo[1].remote


def test_an_epoch_covers_all_core_nodes(spark):
    from graphpush.queries import QUERIES

    log = QUERIES["sage_epoch"](spark, SF, epochs=2).orderBy("epoch", "batch").collect()
    one = [r for r in log if r.epoch == 0]
    assert sum(r.roots for r in one) == sum(r.roots for r in log if r.epoch == 1) > 64
    mean = [sum(r.loss * r.roots for r in log if r.epoch == e) for e in (0, 1)]
    assert mean[1] < mean[0]
