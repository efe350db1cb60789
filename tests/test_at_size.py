import numpy as np
from pyspark.sql import functions as F

from graphpush.graph import build as B
from graphpush.graph.store import GraphStore
from graphpush.ppr import kernel_engine
from graphpush.ppr.config import PushConfig
from graphpush.ppr.kernel import Scratch, frontier_push, solve
from graphpush.queries import QUERIES

SF = "/root/testdata/sf0.001"


def test_rounds_deal_a_shard_to_blocks(spark):
    e = B.part_supplier(spark, SF)
    store, q, eps = GraphStore.build(e, 2), B.default_queries(e, 2), 1e-4
    blocks, n = kernel_engine.shard_blocks(store, 500)
    assert n > 2 and max(len(r.w) for r in blocks.select("w").collect()) < 8 * 4000  # no block has a shard's arcs
    g = kernel_engine.collect_csr(e)
    exact = solve(g, np.searchsorted(g.nodes, [r.source for r in q.orderBy("query_id").collect()]), 0.462)
    p = np.zeros_like(exact)
    for r in kernel_engine.push_by_rounds(store, q, PushConfig(eps=eps), arcs=500).collect():
        p[r.query_id, np.searchsorted(g.nodes, r.node)] = r.p
    assert (exact - p > -1e-12).all() and (exact - p <= eps * g.wdeg + 1e-12).all()


def test_the_kernel_query_goes_beyond_its_budget(spark, monkeypatch):
    whole = {(r.query_id, r.node): r.p for r in QUERIES["push_kernel"](spark, SF).collect()}
    monkeypatch.setattr(kernel_engine, "fits_whole", lambda e, cfg: False)
    sharded = {(r.query_id, r.node): r.p for r in QUERIES["push_kernel"](spark, SF).collect()}
    assert whole == sharded and whole


def test_reach_does_not_keep_paths(spark):
    spark.conf.set("spark.sql.cteRecursionRowLimit", 50)
    try:
        assert QUERIES["sql_recursive_reach"](spark, SF).count() > 50
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")


def test_an_epoch_makes_its_estimates_in_waves(spark, monkeypatch):
    calls, push = [], kernel_engine.push_with_kernel
    monkeypatch.setattr(kernel_engine, "push_with_kernel", lambda *a, **b: calls.append(1) or push(*a, **b))
    log = QUERIES["sage_epoch"](spark, SF).collect()
    assert len(log) > 1 and len(calls) == 1
    assert [r.batch for r in log] == sorted(r.batch for r in log)


def test_queries_read_given_tables(spark):
    n = spark.read.parquet(f"{SF}/customer.parquet").count()
    ring = QUERIES["graph_data_source"](spark, SF).collect()
    assert len(ring) == n and all(r.src < r.dst for r in ring)
    two = QUERIES["graph_two_cluster"](spark, SF)
    assert two.where("src <> dst").count() == two.count() > n
    half = two.select(F.max(F.greatest("src", "dst"))).first()[0] // 2
    assert two.where((F.col("src") <= half) != (F.col("dst") <= half)).count() <= 0.1 * two.count()


def test_sequential_orders_and_the_udtf_push_over_a_given_table(spark):
    e = B.geo_tree(spark, SF)
    g = kernel_engine.collect_csr(e)
    roots = [r.source for r in B.default_queries(e, 2).orderBy("query_id").collect()]
    exact = dict(zip(roots, solve(g, np.searchsorted(g.nodes, roots), 0.462), strict=True))
    seen = {}
    for r in QUERIES["push_sequential_toy"](spark, SF).collect():
        at = np.searchsorted(g.nodes, r.node)
        assert -1e-9 < exact[r.source][at] - r.p <= 1e-5 * g.wdeg[at] + 1e-9 and r.pushes > 1
        seen.setdefault((r.source, r.push_order), set()).add(r.node)
    assert len(seen) == 4
    got = {(r.source, r.node): r.p for r in QUERIES["udtf_push"](spark, SF).collect()}
    want = {}
    for s in roots:
        at, p, *_ = frontier_push(g, int(np.searchsorted(g.nodes, s)), 0.462, 1e-5, Scratch(len(g)))
        want |= {(s, int(g.nodes[v])): round(float(x), 9) for v, x in zip(at, p, strict=True) if x > 0}
    assert got == want
