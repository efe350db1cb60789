import numpy as np
import pytest
from pyspark.sql import functions as F

from graphpush.graph import build as B
from graphpush.graph import partition as P
from graphpush.graph.store import GraphStore
from graphpush.measure import accuracy as A
from graphpush.ppr import dense, kernel_engine, power
from graphpush.ppr.config import PushConfig
from graphpush.ppr.kernel import Scratch, frontier_push, push_one_by_one, solve
from graphpush.ppr.push import forward_push

SF = "/root/testdata/sf0.001"
# Exact and pushed answers of FIXTURES.md at eps 1e-3.
EXACT = {
    "pair": [0.650195059, 0.349804941],
    "path": [0.520562650, 0.326557530, 0.129632408, 0.023247412],
    "tail": [0.561899613, 0.197833419, 0.216925757, 0.023341211],
    "loop": [0.788022065, 0.211977935],
    "dangling": [0.462, 0.062139, 0.186417],
    "two_shards": [0.559653136, 0.195677452, 0.139139319, 0.090541923, 0.014988171],
}
PUSHED = {
    "path": ([0.520232416, 0.324716073, 0.128641754, 0.022633684], 9, 16),
    "tail": ([0.560824449, 0.196755570, 0.216202615, 0.023073586], 10, 31),
    "two_shards": ([0.559148695, 0.195440257, 0.138801029, 0.089725474, 0.014853017], 10, 23),
}


def one(spark, source=0):
    return spark.createDataFrame([(0, source)], "query_id long, source long")


@pytest.mark.parametrize("name", sorted(EXACT))
def test_exact_answers(spark, name):
    g = kernel_engine.collect_csr(B.toy(spark, name))
    assert np.allclose(solve(g, np.array([0]), 0.462)[0], EXACT[name], atol=1e-9)


@pytest.mark.parametrize("name", sorted(PUSHED))
def test_push_answers(spark, name):
    p, steps, pushes = PUSHED[name]
    r = forward_push(GraphStore.build(B.toy(spark, name), 2), one(spark), PushConfig(eps=1e-3))
    assert np.allclose([x.p for x in r.estimates().orderBy("node").collect()], p, atol=1e-9)
    assert (len(r.steps), sum(s["hot_rows"] for s in r.steps)) == (steps, pushes)
    assert abs(A.mass(r).first()["total"] - 1) < 1e-12
    assert A.work_ratio(r) <= 1


def test_threshold_is_strict(spark):
    r = forward_push(GraphStore.build(B.toy(spark, "pair"), 1), one(spark), PushConfig(eps=1.0))
    assert r.estimates().count() == 0


def test_unknown_root_and_bad_parameters(spark):
    with pytest.raises(ValueError, match="99"):
        forward_push(GraphStore.build(B.toy(spark, "pair"), 1), one(spark, 99))
    for bad in ({"alpha": 1.0}, {"eps": 0.0}, {"fetch": "x"}):
        with pytest.raises(ValueError):
            PushConfig(**bad)
    with pytest.raises(RuntimeError):
        forward_push(GraphStore.build(B.toy(spark, "path"), 1), one(spark), PushConfig(eps=1e-6, max_supersteps=2))


@pytest.mark.parametrize("fetch", ["batch", "overlap"])
def test_variants_agree(spark, fetch):
    e = B.part_supplier(spark, SF)
    q = B.default_queries(e, 3)
    want = {(r.query_id, r.node): r.p for r in forward_push(GraphStore.build(e, 2), q, PushConfig(eps=1e-4)).estimates().collect()}
    got = {(r.query_id, r.node): r.p for r in forward_push(GraphStore.build(e, 4, chunk=8), q, PushConfig(eps=1e-4, fetch=fetch)).estimates().collect()}
    assert want.keys() == got.keys() and all(abs(want[k] - got[k]) < 1e-12 for k in want)
    kern = {(r.query_id, r.node): r.p for r in kernel_engine.push_with_kernel(e, q, PushConfig(eps=1e-4)).collect()}
    assert want.keys() == kern.keys() and all(abs(want[k] - kern[k]) < 1e-12 for k in want)


def test_bounds_for_every_order(spark):
    e = B.part_copurchase(spark, SF)
    store = GraphStore.build(e, 3)
    q = B.default_queries(e, 2)
    g = kernel_engine.collect_csr(e)
    sources = [r.source for r in q.orderBy("query_id").collect()]
    exact = solve(g, np.searchsorted(g.nodes, sources), 0.462)
    eps = 1e-4
    for df in (forward_push(store, q, PushConfig(eps=eps, schedule="local_first")).estimates(), kernel_engine.push_by_rounds(store, q, PushConfig(eps=eps))):
        p = np.zeros_like(exact)
        for r in df.collect():
            p[r.query_id, np.searchsorted(g.nodes, r.node)] = r.p
        assert (exact - p > -1e-12).all() and (exact - p <= eps * g.wdeg + 1e-12).all()
    for order in ("fifo", "max_ratio"):
        p, _, _ = push_one_by_one(g, int(np.searchsorted(g.nodes, sources[0])), 0.462, eps, order)
        assert (exact[0] - p > -1e-12).all() and (exact[0] - p <= eps * g.wdeg + 1e-12).all()


def test_power_matches_the_solve(spark):
    e = B.part_supplier(spark, SF)
    q = B.default_queries(e, 2)
    g = kernel_engine.collect_csr(e)
    exact = solve(g, np.searchsorted(g.nodes, [r.source for r in q.orderBy("query_id").collect()]), 0.462)
    got = np.zeros_like(exact)
    for r in power.power_iteration(e, q).collect():
        got[r.query_id, np.searchsorted(g.nodes, r.node)] = r.p
    assert np.abs(exact - got).max() < 1e-9 and power.iterations_for(0.462, 1e-10) == 37


def test_scratch_is_reset(spark):
    g = kernel_engine.collect_csr(B.toy(spark, "tail"))
    s = Scratch(len(g))
    a = frontier_push(g, 0, 0.462, 1e-3, s)[1]
    frontier_push(g, 3, 0.462, 1e-3, s)
    assert np.array_equal(a, frontier_push(g, 0, 0.462, 1e-3, s)[1]) and not s.r.any()


def test_partitioners_are_balanced_and_cut_less(spark):
    from graphpush.sources.tables import generate

    e = generate(spark, "two_cluster", 120, 1)
    cut = {}
    for f in (P.hash_partition, P.multilevel_min_cut, P.label_propagation):
        q = A.partition_quality(e, f(e, 2)).first()
        cut[f.__name__] = q.cut_ratio
        assert q.balance <= 1.2
    assert cut["multilevel_min_cut"] < 0.1 < cut["hash_partition"] and cut["label_propagation"] <= cut["hash_partition"] + 0.05


def moved(df, name):
    """Whether the plan exchanges the rows of the table scan of that name."""
    lines = df._jdf.queryExecution().executedPlan().toString().splitlines()
    at = max(i for i, x in enumerate(lines) if "FileScan" in x and name in x)
    depth = len(lines[at]) - len(lines[at].lstrip(" :+-"))
    for x in reversed(lines[:at]):
        d = len(x) - len(x.lstrip(" :+-"))
        if d < depth:
            depth = d
            if "Exchange" in x:
                return True
            if "Join" in x or "CoGroup" in x:
                return False
    return False


def test_adjacency_is_not_moved(spark):
    e = B.part_supplier(spark, SF)
    store = GraphStore.build(e, 2)
    front = store.locate(B.default_queries(e, 2)).select("query_id", "shard_id", "local_id").hint("merge")
    joined = store.neighbors(front)
    assert not moved(joined, "adjacency") and "Exchange" in joined._jdf.queryExecution().executedPlan().toString()
    plain = front.join(store.adjacency.repartition(3).select("shard_id", "local_id", "nbr_w"), ["shard_id", "local_id"])
    assert moved(plain, "adjacency")  # the probe sees an exchange where there is one
    blocks, n = kernel_engine.shard_blocks(store, 200)
    state = store.locate(B.default_queries(e, 2)).withColumn("r", F.lit(1.0))
    assert n > 1 and not moved(kernel_engine.sharded_step(blocks, state, PushConfig(), n), "blocks")


def test_small_frontiers_are_broadcast(spark):
    e = B.part_supplier(spark, SF)
    store = GraphStore.build(e, 2)
    q = B.default_queries(e, 3)
    front = store.locate(q).select("query_id", "shard_id", "local_id")
    plan = store.neighbors(front, 3)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "PushedFilters: [" in plan and "In(local_id" in plan
    a, b = ({(r.query_id, r.node): r.p for r in forward_push(store, q, PushConfig(eps=1e-4, small_frontier_rows=n)).estimates().collect()} for n in (0, 1000))
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-12 for k in a)


def test_written_stores_open_whole(spark):
    e = B.part_supplier(spark, SF)
    store = GraphStore.build(e, 2)
    store.write("t_store", 4)
    opened = GraphStore.open(spark, "t_store")
    assert opened.shards == 2
    assert sorted(map(tuple, opened.halo(1).collect())) == sorted(map(tuple, store.halo(1).collect()))
    for t in ("adjacency", "assignment", "edges"):
        spark.sql(f"DROP TABLE t_store_{t}")


@pytest.mark.parametrize("cfg", [{}, {"threshold": "count"}, {"threshold": "absolute", "eps": 1e-3}, {"dangling": "self"}, {"dangling": "source"}])
def test_sharded_kernel_is_the_synchronous_push(spark, cfg):
    graph = "page_link" if "dangling" in cfg else "part_supplier"
    e = B.GRAPHS[graph](spark, SF)
    store, q, cfg = GraphStore.build(e, 3, chunk=8), B.default_queries(e, 3), PushConfig(**({"eps": 1e-4} | cfg))
    want = {(r.query_id, r.node): r.p for r in forward_push(store, q, cfg).estimates().collect()}
    got = {(r.query_id, r.node): r.p for r in kernel_engine.push_sharded(store, q, cfg, arcs=300).collect()}
    assert want.keys() == got.keys() and all(abs(want[k] - got[k]) < 1e-12 for k in want)


def test_super_nodes_have_a_first_piece(spark):
    store = GraphStore.build(B.toy(spark, "star"), 2, chunk=1)
    assert store.degrees().count() == 6 and store.chunked()
    assert {r.deg for r in store.degrees().collect()} == {1, 5}


@pytest.mark.parametrize("weighted", [False, True])
def test_sampling_follows_the_weights(spark, weighted):
    e = spark.createDataFrame([(0, 1, 1.0), (0, 2, 3.0), (0, 3, 4.0)], "src long, dst long, w double")
    for chunk in (1, 4096):
        store = GraphStore.build(e, 1, chunk=chunk)
        at = spark.range(4000).select(F.col("id").alias("walk_id"), F.lit(0).cast("long").alias("node"))
        n = {r.nxt: r["count"] / 4000 for r in store.sample_neighbor(at, 1, 5, weighted).groupBy("nxt").count().collect()}
        want = {1: 1 / 8, 2: 3 / 8, 3: 1 / 2} if weighted else {1: 1 / 3, 2: 1 / 3, 3: 1 / 3}
        assert all(abs(n[k] - want[k]) < 0.04 for k in want)


def test_single_fetch_keeps_the_bound(spark):
    e = B.toy(spark, "two_shards")
    r = forward_push(GraphStore.build(e, 2), one(spark), PushConfig(eps=1e-2, fetch="single"))
    p, wdeg = np.zeros(5), kernel_engine.collect_csr(e).wdeg
    for x in r.estimates().collect():
        p[x.node] = x.p
    assert all(s["hot_rows"] >= 1 for s in r.steps)
    assert (np.array(EXACT["two_shards"]) - p >= -1e-9).all() and (np.array(EXACT["two_shards"]) - p <= 1e-2 * wdeg + 1e-9).all()


def test_gradients(spark):
    from graphpush.gnn.train import example, init

    r = np.random.default_rng(0)
    p, x, src, dst = init(3, 4, 2), r.standard_normal((4, 3)), np.array([0, 0, 1, 2]), np.array([1, 2, 3, 0])
    _, _, g = example(p, x, src, dst, 1)
    for k in p:
        i = (0,) * p[k].ndim
        q = {a: b.copy() for a, b in p.items()}
        q[k][i] += 1e-6
        assert abs((example(q, x, src, dst, 1)[0] - example(p, x, src, dst, 1)[0]) / 1e-6 - g[k][i]) < 1e-4


def test_dense_push_is_the_same(spark):
    e = B.toy(spark, "two_shards")
    d = {r.node: r.p for r in dense.dense_push(e, one(spark), PushConfig(eps=1e-3)).collect()}
    assert np.allclose([d[i] for i in range(5)], PUSHED["two_shards"][0], atol=1e-9)


def test_entry_without_the_subpackage(tmp_path):
    import os
    import shutil
    import subprocess
    import sys

    here = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(f"{here}/graphpush", tmp_path / "graphpush", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copytree(f"{here}/tests", tmp_path / "tests", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{here}/__spark_entry__.py", tmp_path)

    def python(*args):
        return subprocess.run([sys.executable, *args], cwd=tmp_path, capture_output=True, text=True)

    out = python("-c", "import __spark_entry__ as e; q = e.queries(); print(len(q), any(k.startswith('op') for k in q))")
    assert out.stdout.split()[1:] == ["False"] and int(out.stdout.split()[0]) > 100, out.stderr
    out = python("-m", "pytest", "tests", "-q", "-x", "-k", "exact_answers or push_answers or scratch")
    assert " passed" in out.stdout and "failed" not in out.stdout, out.stdout
    # Something missing inside the subpackage is an error, not an absence.
    (tmp_path / "graphpush" / "llm").mkdir()
    (tmp_path / "graphpush" / "llm" / "__init__.py").write_text("import no_such_module\n")
    out = python("-c", "import __spark_entry__")
    assert "no_such_module" in out.stderr and out.returncode


def test_weighted_degrees_cover_sinks(spark):
    e = B.toy(spark, "dangling")
    assert {r.node: r.deg for r in B.weighted_degrees(e).collect()} == {0: 2, 1: 0, 2: 0}
    assert B.clean(e.union(spark.createDataFrame([(None, 1, 1.0), (0, 0, -1.0)], e.schema))).count() == e.count()
    assert B.cap_degree(e, 1).select(F.col("dst")).first()[0] == 2


def test_every_parameter_is_read():
    from dataclasses import fields
    from pathlib import Path

    import graphpush

    code = "".join(p.read_text() for p in Path(graphpush.__file__).parent.rglob("*.py") if p.name != "config.py")
    assert all(f".{f.name}" in code for f in fields(PushConfig))
