"""Engines that run numpy kernels on the executors: whole queries over a broadcast graph, supersteps over the
blocks of a sharded one, and shard-local rounds."""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..graph.store import GraphStore
from ..session import bucketed, materialize
from .config import PushConfig
from .kernel import Csr, Scratch, arcs_of, frontier_push

#: Arcs of a block (24 bytes each), and messages that a kernel holds at once.
BLOCK_ARCS, MESSAGES = 4_000_000, 2_000_000
#: Most arcs that a worker pushes over by itself in a round of shards.
ROUND_ARCS = 2_000_000


def collect_csr(edges: DataFrame, budget: int = 512 * 1024 * 1024) -> Csr:
    """The graph as arrays on the driver; refuses more than ``budget`` bytes (24 an arc)."""
    n = edges.count()
    if n * 24 > budget:
        raise ValueError(f"{n} arcs exceed the kernel budget of {budget} bytes; use forward_push")
    t = edges.select("src", "dst", "w").toArrow()
    return Csr(*(t.column(c).to_numpy() for c in ("src", "dst", "w")))


def fits_whole(edges: DataFrame, cfg: PushConfig) -> bool:
    """Whether the graph (24 bytes an arc) is within the budget and within a third of what the driver may collect, as it makes copies."""
    said = re.fullmatch(r"(\d+)([kmgt]?)b?", edges.sparkSession.conf.get("spark.driver.maxResultSize", "1g").strip().lower())
    most = int(said[1]) << 10 * " kmgt".index(said[2] or " ") if said else 1 << 30
    return edges.count() * 24 <= min(cfg.kernel_budget_bytes, most // 3 or cfg.kernel_budget_bytes)  # 0: no limit


def push_with_kernel(edges: DataFrame, queries: DataFrame, cfg: PushConfig = PushConfig(), csr: Csr | None = None, tasks: int | None = None) -> DataFrame:
    """(query_id, source, node, p): a query runs whole in one of ``tasks`` tasks over a broadcast graph of checked size."""
    spark = edges.sparkSession
    shared = spark.sparkContext.broadcast(csr or collect_csr(edges, cfg.kernel_budget_bytes))
    alpha, eps, dangling = cfg.alpha, cfg.eps, cfg.dangling

    def run(batches):
        g, scratch = shared.value, None
        for b in batches:
            scratch = scratch or Scratch(len(g))
            for q, s in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                i = int(np.searchsorted(g.nodes, s))
                if i >= len(g) or g.nodes[i] != s:
                    raise ValueError(f"source not in the graph: {s}")
                seen, p, *_ = frontier_push(g, i, alpha, eps, scratch, dangling)
                keep = p > 0
                m = int(keep.sum())
                yield pa.RecordBatch.from_arrays([pa.array(np.full(m, q)), pa.array(np.full(m, s)), pa.array(g.nodes[seen[keep]]), pa.array(p[keep])], names=["query_id", "source", "node", "p"])

    spread_ = queries.select("query_id", "source").repartition(tasks or spark.sparkContext.defaultParallelism, "query_id")
    return spread_.mapInArrow(run, "query_id long, source long, node long, p double")


class Block:
    """Arrays of one block of a shard: core rows in order of their local id, neighbours as addresses."""

    COLUMNS = {"local": np.int32, "deg": np.int64, "wdeg": np.float64, "count": np.int64, "nbr": np.int64, "w": np.float64, "nbr_wdeg": np.float64}

    def __init__(self, arrays: dict[str, np.ndarray]):
        self.__dict__.update(arrays)
        self.ptr = np.r_[0, np.cumsum(self.count)]

    @classmethod
    def read(cls, t: pa.Table) -> Block:
        return cls({c: np.frombuffer(t.column(c)[0].as_py(), kind) for c, kind in cls.COLUMNS.items()})

    @staticmethod
    def pack(t: pa.Table) -> pa.Table:
        t = t.sort_by([("local_id", "ascending"), ("chunk", "ascending")])
        local, size = t.column("local_id").to_numpy(), np.array([len(x) for x in t.column("nbr_w")], np.int64)
        head = np.flatnonzero(np.r_[True, local[1:] != local[:-1]])  # pieces of a super-node lie side by side
        flat = {c: t.column(c).combine_chunks().flatten().to_numpy(zero_copy_only=False) for c in ("nbr_shard", "nbr_local", "nbr_w", "nbr_wdeg")}
        cols = {
            "local": local[head], "deg": t.column("deg").to_numpy()[head], "wdeg": t.column("wdeg").to_numpy()[head], "count": np.add.reduceat(size, head),
            "nbr": (flat["nbr_shard"].astype(np.int64) << 32) | flat["nbr_local"].astype(np.int64), "w": flat["nbr_w"], "nbr_wdeg": flat["nbr_wdeg"],
        }
        out = {k: [t.column(k)[0].as_py()] for k in ("shard_id", "block")}
        return pa.table({"shard_id": pa.array(out["shard_id"], pa.int32()), "block": pa.array(out["block"], pa.int32())} | {k: pa.array([cols[k].astype(kind).tobytes()], pa.binary()) for k, kind in Block.COLUMNS.items()})


def shard_blocks(store: GraphStore, arcs: int | None = None) -> tuple[DataFrame, int]:
    """(blocks, blocks a shard): every shard's rows dealt to blocks of about ``arcs`` arcs, prepared once as arrays and
    bucketed by (shard_id, block), so that supersteps do not move them. A node's arcs have to fit one worker.
    """
    arcs = arcs or BLOCK_ARCS
    most = store.adjacency.groupBy("shard_id").agg(F.sum(F.size("nbr_w")).alias("n")).agg(F.max("n")).first()[0] or 0
    n = max(1, -(-int(most) // arcs))
    rows = store.adjacency.select("shard_id", F.pmod("local_id", F.lit(n)).cast("int").alias("block"), "local_id", "chunk", "wdeg", "deg", "nbr_shard", "nbr_local", "nbr_w", "nbr_wdeg")
    schema = "shard_id int, block int, " + ", ".join(f"{c} binary" for c in Block.COLUMNS)
    return bucketed(rows.groupBy("shard_id", "block").applyInArrow(Block.pack, schema), "blocks", "shard_id", "block"), n


def _summed(query: np.ndarray, place: np.ndarray, *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """(query, place, sums of the first value, any of the others) by query and place, in order."""
    order = np.lexsort((place, query))
    query, place = query[order], place[order]
    head = np.flatnonzero(np.r_[True, (query[1:] != query[:-1]) | (place[1:] != place[:-1])][: len(query)])
    return query[head], place[head], np.add.reduceat(values[0][order], head), *(v[order][head] for v in values[1:])


_STATE = "query_id long, shard_id int, local_id int, wdeg double, r double, kind int"
#: What a row of a superstep is: residual that waits or arrives, gain of a pushed node, mass lost at a dangling node.
WAITING, GAIN, LOST = 0, 1, 2


def sharded_step(blocks: DataFrame, state: DataFrame, cfg: PushConfig, n: int) -> DataFrame:
    """One superstep: the residual goes to the block of its node, is summed and tested there, and what passes is pushed.

    Only the state moves; the blocks lie in their buckets.
    """
    alpha, eps, threshold, dangling = cfg.alpha, cfg.eps, cfg.threshold, cfg.dangling

    def push(block: pa.Table, rows: pa.Table) -> pa.Table:
        out: list[tuple] = []

        def add(query, shard, local, wdeg, r, kind):
            m = len(query)
            out.append((query, np.broadcast_to(np.int32(shard), m) if np.isscalar(shard) else shard.astype(np.int32), local.astype(np.int32), wdeg, r, np.full(m, kind, np.int32)))

        if rows.num_rows:
            g, own = Block.read(block), int(rows.column("shard_id")[0].as_py())
            q, local, r = (rows.column(c).to_numpy() for c in ("query_id", "local_id", "r"))
            q, at, r = _summed(q, np.searchsorted(g.local, local), r)
            wdeg = g.wdeg[at]
            hot = r > eps * {"weighted": wdeg, "count": g.deg[at].astype(float), "absolute": np.ones(len(at))}[threshold]
            add(q[~hot], own, g.local[at[~hot]], wdeg[~hot], r[~hot], WAITING)
            q, at, r, wdeg = q[hot], at[hot], r[hot], wdeg[hot]
            dead = wdeg <= 0
            add(q, own, g.local[at], wdeg, np.where(dead & (dangling == "self"), r, alpha * r), GAIN)
            if dangling == "source":
                add(q[dead], own, g.local[at[dead]], wdeg[dead], (1 - alpha) * r[dead], LOST)
            q, at, share = q[~dead], at[~dead], (1 - alpha) * r[~dead] / wdeg[~dead]
            size = np.cumsum(g.ptr[at + 1] - g.ptr[at])
            lo = 0
            while lo < len(q):
                before = size[lo - 1] if lo else 0
                hi = max(lo + 1, int(np.searchsorted(size, before + MESSAGES)))
                arcs, count = arcs_of(g, at[lo:hi])
                to, address, sent, d = _summed(np.repeat(q[lo:hi], count), g.nbr[arcs], np.repeat(share[lo:hi], count) * g.w[arcs], g.nbr_wdeg[arcs])
                add(to, address >> 32, address & 0xFFFFFFFF, d, sent, WAITING)
                lo = hi
        names = ["query_id", "shard_id", "local_id", "wdeg", "r", "kind"]
        if not out:
            return pa.table({n_: pa.array([], t) for n_, t in zip(names, (pa.int64(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.int32()), strict=True)})
        return pa.table(dict(zip(names, (np.concatenate(c) for c in zip(*out, strict=True)), strict=True)))

    dealt = state.select("query_id", F.col("shard_id"), "local_id", "r", F.pmod("local_id", F.lit(n)).cast("int").alias("block"))
    return blocks.groupBy("shard_id", "block").cogroup(dealt.groupBy("shard_id", "block")).applyInArrow(push, _STATE)


def push_sharded(store: GraphStore, queries: DataFrame, cfg: PushConfig = PushConfig(), arcs: int | None = None) -> DataFrame:
    """(query_id, source, node, p) by supersteps over the blocks: the synchronous schedule, for graphs of any size."""
    blocks, n = shard_blocks(store, arcs)
    start = materialize(store.locate(queries).select("query_id", "shard_id", "local_id", "wdeg", F.lit(1.0).alias("r")), "start")
    state, gains = start, None
    for _ in range(cfg.max_supersteps + 1):
        seen = Observation()
        done = materialize(sharded_step(blocks, state, cfg, n).observe(seen, F.count(F.when(F.col("kind") == GAIN, 1)).alias("pushed")), "superstep")
        if not seen.get["pushed"]:
            break
        mine = done.where(F.col("kind") == GAIN).select("query_id", "shard_id", "local_id", "r")
        gains = mine if gains is None else gains.unionByName(mine)
        state = done.where(F.col("kind") == WAITING).select("query_id", "shard_id", "local_id", "wdeg", "r")
        if cfg.dangling == "source":
            back = done.where(F.col("kind") == LOST).groupBy("query_id").agg(F.sum("r").alias("r"))
            state = state.unionByName(start.drop("r").join(back, "query_id").select(*state.columns))
    else:
        raise RuntimeError(f"rows still pass the threshold after {cfg.max_supersteps} supersteps")
    if gains is None:
        gains = start.where("false").select("query_id", "shard_id", "local_id", "r")
    p = gains.groupBy("query_id", "shard_id", "local_id").agg(F.sum("r").alias("p"))
    return p.join(store.assignment, ["shard_id", "local_id"]).join(queries.select("query_id", "source"), "query_id").select("query_id", "source", "node", "p")


def push_kernel(store: GraphStore, queries: DataFrame, cfg: PushConfig = PushConfig()) -> DataFrame:
    """Estimates by the kernel engine: the graph broadcast whole if its checked size is within the budget, else by shards."""
    whole = store.edges is not None and cfg.threshold == "weighted" and fits_whole(store.edges, cfg)
    return push_with_kernel(store.edges, queries, cfg) if whole else push_sharded(store, queries, cfg)


def push_by_rounds(store: GraphStore, queries: DataFrame, cfg: PushConfig = PushConfig(), max_rounds: int = 500, arcs: int | None = None) -> DataFrame:
    """(query_id, source, node, p): every shard pushes its own nodes until quiet, then residual at halo nodes moves to its owner.

    Shuffles follow the number of shard crossings of the mass; the shards, prepared once, stay in their buckets. A
    shard of more than ROUND_ARCS arcs is dealt to blocks that push like shards of their own, so that a worker holds a
    block and not a shard; the digits differ from the synchronous schedule within the same bound.
    """
    alpha, eps = cfg.alpha, cfg.eps
    blocks, n = shard_blocks(store, arcs or ROUND_ARCS)
    state = materialize(store.locate(queries).select("query_id", "shard_id", "local_id", F.lit(1.0).alias("r"), F.lit(0.0).alias("p")), "rounds")

    def local(block: pa.Table, rows: pa.Table) -> pa.Table:
        names = ["query_id", "shard_id", "local_id", "r", "p", "kind"]
        if not rows.num_rows:
            return pa.table({n_: pa.array([], t) for n_, t in zip(names, (pa.int64(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.int32()), strict=True)})
        g, own = Block.read(block), int(rows.column("shard_id")[0].as_py())
        core = (np.int64(own) << 32) | g.local.astype(np.int64)
        ids = np.union1d(core, g.nbr)
        at = np.searchsorted(ids, core)
        nbr, row = np.searchsorted(ids, g.nbr), np.full(len(ids), -1)
        row[at] = np.arange(len(core))
        limit = np.full(len(ids), np.inf)  # halo nodes wait for their owner
        limit[at] = eps * g.wdeg
        q, v, r0, p0 = (rows.column(c).to_numpy() for c in ("query_id", "local_id", "r", "p"))
        place, r, p, out = at[np.searchsorted(g.local, v)], np.zeros(len(ids)), np.zeros(len(ids)), []
        order = np.argsort(q, kind="stable")
        for mine in np.split(order, np.flatnonzero(np.diff(q[order])) + 1):
            r[:], p[:], pushed = 0, 0, 0
            np.add.at(r, place[mine], r0[mine])
            np.add.at(p, place[mine], p0[mine])
            while True:
                front = np.flatnonzero(r > limit)
                if not len(front):
                    break
                mass, rows_ = r[front], row[front]
                pushed += len(front)
                r[front] = 0
                p[front] += alpha * mass
                live = g.wdeg[rows_] > 0
                arcs, count = arcs_of(g, rows_[live])
                r += np.bincount(nbr[arcs], np.repeat((1 - alpha) * mass[live] / g.wdeg[rows_[live]], count) * g.w[arcs], minlength=len(ids))
            keep = np.flatnonzero((r > 0) | (p > 0))
            out.append((np.full(len(keep), q[mine[0]]), (ids[keep] >> 32).astype(np.int32), (ids[keep] & 0xFFFFFFFF).astype(np.int32), r[keep], p[keep], np.full(len(keep), int(pushed > 0), np.int32)))
        return pa.table(dict(zip(names, (np.concatenate(c) for c in zip(*out, strict=True)), strict=True)))

    for _ in range(max_rounds):
        seen = Observation()
        dealt = state.withColumn("block", F.pmod("local_id", F.lit(n)).cast("int"))
        moved = blocks.groupBy("shard_id", "block").cogroup(dealt.groupBy("shard_id", "block")).applyInArrow(local, "query_id long, shard_id int, local_id int, r double, p double, kind int")
        moved = moved.observe(seen, F.sum("kind").alias("pushed"))
        state = materialize(moved.groupBy("query_id", "shard_id", "local_id").agg(F.sum("r").alias("r"), F.sum("p").alias("p")), "rounds")
        if not seen.get["pushed"]:
            p = state.where("p > 0").join(store.assignment, ["shard_id", "local_id"])
            return p.join(queries, "query_id").select("query_id", "source", "node", "p")
    raise RuntimeError("shards still exchange residual after max_rounds")
