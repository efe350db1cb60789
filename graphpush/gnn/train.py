"""Two-layer mean-aggregator network trained on mini-batch rows with summed gradients."""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.store import GraphStore
from ..ppr import kernel_engine
from ..ppr.config import PushConfig
from ..session import materialize, shared_dir
from .minibatch import pack_subgraphs


def init(dim: int, hidden: int, classes: int, seed: int = 0) -> dict[str, np.ndarray]:
    r = np.random.default_rng(seed)
    shape = {"s1": (dim, hidden), "n1": (dim, hidden), "b1": (hidden,), "s2": (hidden, classes), "n2": (hidden, classes), "b2": (classes,)}
    return {k: r.standard_normal(s) / np.sqrt(s[0]) if len(s) > 1 else np.zeros(s) for k, s in shape.items()}


def example(p: dict, x: np.ndarray, src: np.ndarray, dst: np.ndarray, y: int):
    """(loss, right, gradients) of one subgraph, ego node 0."""
    n = len(x)
    a = np.zeros((n, n))
    np.add.at(a, (src, dst), 1.0)
    a /= np.maximum(a.sum(axis=1, keepdims=True), 1)
    m1 = a @ x
    z1 = x @ p["s1"] + m1 @ p["n1"] + p["b1"]
    h = np.maximum(z1, 0)
    m2 = a[0] @ h
    logit = h[0] @ p["s2"] + m2 @ p["n2"] + p["b2"]
    e = np.exp(logit - logit.max())
    prob = e / e.sum()
    g = prob.copy()
    g[y] -= 1
    gh = np.outer(a[0], p["n2"] @ g)
    gh[0] += p["s2"] @ g
    gz = gh * (z1 > 0)
    return -np.log(prob[y] + 1e-300), int(prob.argmax() == y), {"s1": x.T @ gz, "n1": m1.T @ gz, "b1": gz.sum(axis=0), "s2": np.outer(h[0], g), "n2": np.outer(m2, g), "b2": g}


def gradients(batch: DataFrame, params: dict) -> tuple[float, float, dict, int]:
    """Sums over all rows: each task sends one gradient, the driver adds them (the all-reduce of a step)."""
    shared = batch.sparkSession.sparkContext.broadcast(params)
    names = sorted(params)

    def run(batches):
        p, total, loss, right, n = shared.value, {k: np.zeros_like(v) for k, v in shared.value.items()}, 0.0, 0, 0
        for b in batches:
            for x, s, d, y in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                one, ok, g = example(p, np.array(x, float), np.array(s, int), np.array(d, int), y)
                loss, right, n = loss + one, right + ok, n + 1
                for k in names:
                    total[k] += g[k]
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([loss]), pa.array([float(right)]), pa.array([n]), pa.array([np.concatenate([total[k].ravel() for k in names]).tobytes()])], names=["loss", "hits", "n", "g"])

    rows = batch.select("x", "edge_src", "edge_dst", "y").mapInArrow(run, "loss double, hits double, n long, g binary").collect()
    if not rows:
        return 0.0, 0.0, {k: np.zeros_like(v) for k, v in params.items()}, 0
    flat = sum(np.frombuffer(r["g"], float) for r in sorted(rows, key=lambda r: r["g"]))
    out, at = {}, 0
    for k in names:
        out[k] = flat[at : at + params[k].size].reshape(params[k].shape)
        at += params[k].size
    n = sum(r["n"] for r in rows)
    return sum(r["loss"] for r in rows), sum(r["hits"] for r in rows), out, n


class Adam:
    """Steps on the driver over summed gradients."""

    def __init__(self, p: dict, rate: float):
        self.p, self.rate, self.t = p, rate, 0
        self.m, self.v = ({k: np.zeros_like(x) for k, x in p.items()} for _ in range(2))

    def step(self, g: dict, n: int) -> None:
        self.t += 1
        for k in self.p:
            d = g[k] / n
            self.m[k], self.v[k] = 0.9 * self.m[k] + 0.1 * d, 0.999 * self.v[k] + 0.001 * d * d
            self.p[k] = self.p[k] - self.rate * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.999**self.t)) + 1e-8)


def fit_sage(batch: DataFrame, dim: int, classes: int, hidden: int = 16, steps: int = 10, rate: float = 0.02, seed: int = 0):
    """(parameters, [(mean loss, accuracy) of each step]) of full-batch steps over fixed rows."""
    adam, log = Adam(init(dim, hidden, classes, seed), rate), []
    for _ in range(steps):
        loss, hits, g, n = gradients(batch, adam.p)
        log.append((loss / n, hits / n))
        adam.step(g, n)
    return adam.p, log


#: Roots whose estimates and subgraphs are made in one go.
WAVE_ROOTS = 20_000


def dealt(store: GraphStore, size: int = 64, seed: int = 0) -> tuple[DataFrame, int]:
    """(query_id, source, batch) of all core nodes with arcs, dealt to batches of about ``size`` by a hash; and the number of batches."""
    nodes = materialize(store.adjacency.where("chunk = 0 AND deg > 0").select(F.col("node").alias("query_id"), F.col("node").alias("source")), "core")
    n = max(1, -(-nodes.count() // size))
    return materialize(nodes.withColumn("batch", F.pmod(F.xxhash64("source", F.lit(seed)), F.lit(n)).cast("int")), "batches"), n


def fit_epochs(store: GraphStore, features: DataFrame, dim: int, classes: int, cfg: PushConfig, size: int = 64, k: int = 20, hidden: int = 16, epochs: int = 1, rate: float = 0.02, seed: int = 0):
    """(parameters, [(epoch, batch, roots, mean loss, accuracy)]): every batch one synchronised gradient step; an epoch
    goes over all core nodes. Estimates and subgraphs do not depend on the parameters, so those of many batches (about
    WAVE_ROOTS roots) are made together and written by batch, and a step reads its own batch alone.
    """
    adam, log = Adam(init(dim, hidden, classes, seed), rate), []
    spark = store.edges.sparkSession
    whole = kernel_engine.fits_whole(store.edges, cfg)
    csr = kernel_engine.collect_csr(store.edges, cfg.kernel_budget_bytes) if whole else None
    for epoch in range(epochs):
        roots, n = dealt(store, size, seed + epoch)
        wave = max(1, WAVE_ROOTS // size)
        for lo in range(0, n, wave):
            mine = roots.where(F.col("batch").between(lo, lo + wave - 1))
            p = kernel_engine.push_with_kernel(store.edges, mine, cfg, csr) if csr else kernel_engine.push_sharded(store, mine, cfg)
            rows = pack_subgraphs(materialize(p, "batch-ppr"), store.edges, features, k)
            rows = rows.join(mine.select("query_id", "batch"), "query_id").repartition("batch")
            at = f"{shared_dir(spark)}/subgraphs-{uuid.uuid4().hex}"
            rows.write.partitionBy("batch").parquet(at)
            kind = rows.drop("batch").schema
            there = [r[0] for r in mine.select("batch").distinct().orderBy("batch").collect()]
            for i in there:
                loss, hits, g, m = gradients(spark.read.schema(kind).parquet(f"{at}/batch={i}"), adam.p)
                if m:
                    log.append((epoch, i, m, loss / m, hits / m))
                    adam.step(g, m)
    return adam.p, log
