import numpy as np
import pytest
from pyspark.sql import functions as F

from graphpush import queries
from graphpush.graph import build as B
from graphpush.graph.store import GraphStore
from graphpush.ppr import kernel_engine, power, product
from graphpush.ppr.config import PushConfig
from graphpush.ppr.kernel import solve
from graphpush.ppr.push import forward_push
from graphpush.ppr.refresh import refresh_vectors

SF = "/root/testdata/sf0.001"


def vectors(df, g, q):
    out = np.zeros((q, len(g)))
    for r in df.collect():
        out[r.query_id, np.searchsorted(g.nodes, r.node)] = r.p
    return out


def test_products_by_blocks_and_waves_are_the_power_iteration(spark, monkeypatch):
    e = B.part_supplier(spark, SF)
    q = B.default_queries(e, 3)
    g = kernel_engine.collect_csr(e)
    exact = solve(g, np.searchsorted(g.nodes, [r.source for r in q.orderBy("query_id").collect()]), 0.462)
    monkeypatch.setattr(product, "BLOCK_ARCS", 700)
    arcs = product.Arcs.build(e)
    assert arcs.n_blocks > 5 and arcs.blocks.count() == arcs.n_blocks
    monkeypatch.setattr(product, "DENSE_BYTES", 2 * 8 * len(arcs))  # waves of two queries
    assert np.abs(exact - vectors(power.power_iteration(e, q, arcs=arcs), g, 3)).max() < 1e-9
    assert product.Arcs.build(e, budget=8) is None


def test_joined_products_stay_on_the_nodes_reached(spark):
    # Two components, one without any root: after two rounds of no growth the matrix holds the other alone.
    e = B.toy(spark, "two_parts")
    q = spark.createDataFrame([(0, 0)], "query_id long, source long")
    p = {r.node: r.p for r in power.joined_products(e, q, 0.462, 37, every=2).collect()}
    assert p.keys() == {0, 1} and abs(p[0] - 0.650195059) < 1e-9 and abs(p[1] - 0.349804941) < 1e-9
    # An unknown source has no vector here; the joins give it what stops at once.
    lost = power.power_iteration(e, spark.createDataFrame([(0, 99)], q.schema)).collect()
    assert [(r.node, r.p) for r in lost] == [(99, 0.462)]


def test_dense_vectors_push_as_the_frames_do(spark):
    e = B.part_supplier(spark, SF)
    store, q, cfg = GraphStore.build(e, 2), B.default_queries(e, 3), PushConfig(eps=1e-4)
    want = forward_push(store, q, cfg)
    arcs, steps = product.Arcs.build(store.edges), []
    got = arcs.in_waves(*arcs.places(q), lambda r: arcs.push(r, cfg, steps))
    a, b = ({(r.query_id, r.source, r.node): r.p for r in df.collect()} for df in (want.estimates(), got))
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-12 for k in a)
    assert steps == [s["hot_rows"] for s in want.steps]
    with pytest.raises(ValueError):
        arcs.push(np.zeros((1, len(arcs))), PushConfig(dangling="self"), [])


def test_vectors_are_refreshed_to_the_new_graph(spark):
    e, eps = B.part_supplier(spark, SF), 1e-4
    q, cfg = B.default_queries(e, 2), PushConfig(eps=1e-4)
    one = e.orderBy("src", "dst").first()
    ends = F.col("src").isin(one.src, one.dst) & F.col("dst").isin(one.src, one.dst)
    # A new node with a smaller id than all others shifts the numbers of the nodes.
    more = spark.createDataFrame([(-4, one.dst, 2.0), (one.dst, -4, 2.0)], e.schema)
    new = e.withColumn("w", F.when(ends, F.lit(25.0)).otherwise(F.col("w"))).unionByName(more)
    done, arcs = queries.refreshed(e, new, q, cfg)
    assert arcs is not None
    g = kernel_engine.collect_csr(new)
    exact = solve(g, np.searchsorted(g.nodes, [r.source for r in q.orderBy("query_id").collect()]), 0.462)
    assert (np.abs(exact - vectors(done, g, 2)) <= eps * g.wdeg + 1e-9).all()
    old, steps = product.Arcs.build(e), []
    asked, at = old.places(q)
    start = np.zeros((2, len(old)))
    start[np.arange(2), at] = 1.0
    p = old.push(start, cfg, [])
    same = refresh_vectors(p, old.nodes, start, old, cfg, steps)
    assert not steps and (same == p).all()
    with pytest.raises(ValueError):
        few = product.Arcs.build(B.toy(spark, "pair"))
        refresh_vectors(p, old.nodes, np.zeros((2, len(few))), few, cfg, [])


def test_estimates_below_zero_stay_in_the_refreshed_rows(spark):
    arcs = product.Arcs.build(B.toy(spark, "pair"))
    got = arcs.rows([(0, int(arcs.nodes[0]))], np.array([[0.5, -1e-6] + [0.0] * (len(arcs) - 2)]), signed=True)
    assert sorted(r.p for r in got.collect()) == [-1e-6, 0.5]


def test_sixteen_vectors_of_a_large_graph_are_one_wave(spark, monkeypatch):
    arcs, waves = product.Arcs(np.arange(1_200_000), np.ones(1_200_000), spark.range(0), 1), []
    monkeypatch.setattr(arcs, "rows", lambda asked, p, signed: waves.append(len(asked)) or spark.range(0))
    arcs.in_waves([(i, i) for i in range(16)], np.arange(16), lambda start: start)
    assert waves == [16]
    monkeypatch.setattr(product, "DENSE_BYTES", 15 * 8 * len(arcs))
    arcs.in_waves([(i, i) for i in range(16)], np.arange(16), lambda start: start)
    assert waves == [16, 8, 8]  # even ones


@pytest.mark.parametrize("far", [1, 10**9])
def test_products_of_hubs_in_pieces_are_those_of_the_matrix(spark, monkeypatch, far):
    # Node 0 has more in-arcs than are gathered at once; far ids have no table of numbers; weights of one half of the arcs repeat.
    rng = np.random.default_rng(3)
    pairs = sorted({(int(a), int(b)) for a, b in rng.integers(0, 40, (300, 2))} | {(i, 0) for i in range(40)})
    rows = [(a * far, b * far, float(rng.random()) if b % 2 else 0.5) for a, b in pairs]
    for name, value in (("GATHER", 7), ("BLOCK_ARCS", 30), ("PIECE_ARCS", 50)):
        monkeypatch.setattr(product, name, value)
    arcs = product.Arcs.build(spark.createDataFrame(rows, "src long, dst long, w double").repartition(3))
    dense = np.zeros((len(arcs), len(arcs)))
    for a, b, w in rows:
        dense[tuple(np.searchsorted(arcs.nodes, (a, b)))] = w
    x = rng.random((3, len(arcs)))
    x[:, ::2] = 0
    assert np.abs(arcs.times(x) - x @ dense).max() < 1e-12
    one = np.zeros((len(arcs), 1))
    one[5] = 1.0
    assert {int(k) for to, _ in arcs.sums(one) for k in to} == set(np.flatnonzero(dense[5]))
    assert all(not len(to) for to, _ in arcs.sums(np.zeros((len(arcs), 2))))
    codes = [len(r.codes) > 0 for r in arcs.blocks.collect()]
    assert any(codes) and not all(codes)


def test_pairs_of_an_order_are_shuffled_once(spark):
    plan = B.part_copurchase(spark, SF)._jdf.queryExecution().executedPlan().toString()
    # Both sides of the join by order (one exchange, used again), and the pairs; parallel arcs are not looked for.
    assert plan.count("Exchange hashpartitioning(l_orderkey#") == 2 and plan.count("Exchange hashpartitioning(") == 3
