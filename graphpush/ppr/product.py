"""Products of the arcs' matrix with a few dense vectors: blocks of arcs stay where they are, the vectors are broadcast.

The vectors of the queries lie on the driver, within ``DENSE_BYTES`` a wave; the arcs never do. A graph of so many nodes
that one vector exceeds them has no such form (``Arcs.build`` gives None), and the engines of joins take it.
"""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.build import weighted_degrees
from ..session import in_few_tasks, materialize, release
from .config import PushConfig

#: Arcs of a block (6 to 12 bytes each), and arcs that are numbered and dealt to blocks at once.
BLOCK_ARCS, PIECE_ARCS = 500_000, 2_000_000
#: Bytes of the vectors of one wave of queries, and of one vector of all nodes.
DENSE_BYTES, VECTOR_BYTES = 160 << 20, 64 << 20
#: Arcs from which the shuffle files of the edges and of the blocks are given up at once, and not when Spark comes to it.
RELEASE_ARCS = 10_000_000
#: Arcs whose sources' values (a row of all queries each) are gathered at once: they stay in the cache.
GATHER = 4_096


def numbers(ids: np.ndarray) -> Callable[[np.ndarray], np.ndarray]:
    """The place of a node's id in ``ids`` (sorted): by a table where the ids lie close, else by bisection."""
    if len(ids) and int(ids[-1]) - int(ids[0]) < 16 * len(ids):
        table = np.zeros(int(ids[-1]) - int(ids[0]) + 1, np.int32)
        table[ids - ids[0]] = np.arange(len(ids), dtype=np.int32)
        return lambda x: table[x - ids[0]]
    return lambda x: np.searchsorted(ids, x).astype(np.int32)


def in_order(x: np.ndarray, below: int) -> np.ndarray:
    """The stable order of ``x``, numbers under ``below``; 16 bits are sorted by digits."""
    return np.argsort(x.astype(np.uint16) if below <= 1 << 16 else x, kind="stable")


def coded(w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(values, codes): weights as places among their distinct values; where those are no fewer, or too many for 16 bits, the weights and no codes."""
    values, codes = np.unique(w, return_inverse=True)
    return (values, codes.astype(np.uint16)) if len(values) <= min(1 << 16, len(w) // 2) else (w, np.zeros(0, np.uint16))


def row_sums(src: np.ndarray, w: np.ndarray, starts: np.ndarray, x: np.ndarray) -> np.ndarray:
    """The sums of ``w * x[src]`` (rows of all queries) from each of ``starts`` to the next; none of them is empty."""
    out = np.zeros((len(starts), x.shape[1]))
    for lo in range(0, len(src), GATHER):
        hi = min(len(src), lo + GATHER)
        a, z = np.searchsorted(starts, lo, "right") - 1, np.searchsorted(starts, hi)
        rows = x.take(src[lo:hi], axis=0)
        rows *= w[lo:hi, None]
        out[a:z] += np.add.reduceat(rows, np.maximum(starts[a:z] - lo, 0), axis=0)
    return out


class Arcs:
    """The arcs of a graph in blocks by target, ordered by target, written once. Nodes are numbered in order of their ids."""

    def __init__(self, nodes: np.ndarray, wdeg: np.ndarray, blocks: DataFrame, n_blocks: int):
        self.nodes, self.wdeg, self.blocks, self.n_blocks = nodes, wdeg, blocks, n_blocks
        self.share = np.divide(1.0, wdeg, out=np.zeros_like(wdeg), where=wdeg > 0)

    @classmethod
    def build(cls, edges: DataFrame, budget: int | None = None) -> Arcs | None:
        spark, budget = edges.sparkSession, VECTOR_BYTES if budget is None else budget
        many = edges.count()
        if many >= RELEASE_ARCS:
            release(spark)
        deg = materialize(weighted_degrees(in_few_tasks(edges)).select("node", "wdeg"), "degrees")
        if deg.count() * 8 > budget:
            return None
        t = deg.toArrow()
        nodes, wdeg = (t.column(c).to_numpy() for c in ("node", "wdeg"))
        order = np.argsort(nodes)
        nodes, wdeg = nodes[order], wdeg[order].astype(float)
        n, size = max(1, -(-many // BLOCK_ARCS)), len(nodes)
        kind = np.uint16 if size <= n << 16 else np.int32  # of a target's place in its block
        ids = spark.sparkContext.broadcast(nodes)

        def dealt(batches):
            """A row a block and piece of arcs: the shuffle moves few rows of many arcs each."""
            place, held, rows = numbers(ids.value), [], 0

            def flush():
                src, dst, w = (np.concatenate(c) for c in zip(*held, strict=True))
                src, dst = place(src), place(dst)
                block = dst % n
                order = in_order(block, n)
                src, at, w, block = src[order], (dst // n)[order].astype(kind), w[order], block[order]
                first = np.flatnonzero(np.r_[True, block[1:] != block[:-1]])
                cuts = list(zip(first, [*first[1:], len(block)], strict=True))
                binary = [pa.array([x[lo:hi].tobytes() for lo, hi in cuts], pa.binary()) for x in (src, at, w)]
                return pa.RecordBatch.from_arrays([pa.array(block[first], pa.int32()), *binary], names=["block", "src", "at", "w"])

            for b in batches:
                if b.num_rows:
                    held.append([b.column(i).to_numpy() for i in range(3)])
                    rows += b.num_rows
                if rows >= PIECE_ARCS:
                    yield flush()
                    held, rows = [], 0
            if held:
                yield flush()

        def packed(t: pa.Table) -> pa.Table:
            block = t.column("block")[0].as_py()
            src, at, w = (np.frombuffer(b"".join(t.column(c).to_pylist()), k) for c, k in (("src", np.int32), ("at", kind), ("w", np.float64)))
            order = in_order(at, len(range(block, size, n)))
            at = at[order]
            starts = np.flatnonzero(np.r_[True, at[1:] != at[:-1]]).astype(np.int32)
            values, codes = coded(w[order])
            raw = {"src": src[order], "values": values, "codes": codes, "starts": starts, "targets": at[starts].astype(np.int32) * np.int32(n) + np.int32(block)}
            return pa.table({"block": pa.array([block], pa.int32())} | {c: pa.array([x.tobytes()], pa.binary()) for c, x in raw.items()})

        rows = edges.select("src", "dst", "w").mapInArrow(dealt, "block int, src binary, at binary, w binary")
        blocks = materialize(rows.groupBy("block").applyInArrow(packed, "block int, src binary, values binary, codes binary, starts binary, targets binary"), "arcs")
        ids.unpersist()
        if many >= RELEASE_ARCS:
            release(spark)
        return cls(nodes, wdeg, blocks, n)

    def __len__(self) -> int:
        return len(self.nodes)

    def sums(self, x: np.ndarray, at: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """For ``x`` (nodes, or those numbered ``at``, by queries): numbers of nodes, and for each the sums over its in-arcs
        of weight times the row at the source. Only rows with a value are sent, and only nodes that an arc from one of them enters come back.
        """
        size, q = len(self), x.shape[1]
        full = np.flatnonzero(x.any(axis=1))
        some = None if len(full) == size else (full if at is None else at[full]).astype(np.int32)
        sent = self.blocks.sparkSession.sparkContext.broadcast((some, x if len(full) == len(x) else x[full]))

        def run(batches):
            some, x = sent.value
            if some is not None:
                place = np.full(size, -1, np.int32)
                place[some] = np.arange(len(some), dtype=np.int32)
            for b in batches:
                for i in range(b.num_rows):
                    src, w, codes, starts, to = (np.frombuffer(b.column(k)[i].as_buffer(), kind) for k, kind in enumerate((np.int32, np.float64, np.uint16, np.int32, np.int32), 1))
                    w = w.take(codes) if len(codes) else w
                    if some is not None:
                        src = place[src]
                        keep = np.flatnonzero(src >= 0)
                        src, w, starts = src[keep], w[keep], np.searchsorted(keep, starts)
                        left = starts < np.append(starts[1:], len(keep))
                        starts, to = starts[left], to[left]
                    got = row_sums(src, w, starts, x)
                    yield pa.RecordBatch.from_arrays([pa.array([to.tobytes()], pa.binary()), pa.array([got.tobytes()], pa.binary())], names=["targets", "sums"])

        t = self.blocks.mapInArrow(run, "targets binary, sums binary").toArrow()
        sent.destroy()
        return ((np.frombuffer(to.as_buffer(), np.int32), np.frombuffer(got.as_buffer(), float).reshape(-1, q)) for to, got in zip(t.column(0), t.column(1), strict=True))

    def times(self, x: np.ndarray) -> np.ndarray:
        """For every row of ``x`` (queries, nodes) and every node the sum over its in-arcs of weight times value at the source."""
        out = np.zeros(x.T.shape)
        for to, got in self.sums(x.T):
            out[to] = got
        return out.T

    def places(self, queries: DataFrame) -> tuple[list[tuple[int, int]], np.ndarray] | None:
        """The queries (query_id, source) in order and the number of each source's node; None if a source is no node or an id comes twice."""
        asked = sorted((r[0], r[1]) for r in queries.select("query_id", "source").collect())
        source = np.array([s for _, s in asked], np.int64)
        at = np.searchsorted(self.nodes, source)
        known = (at < len(self)) & (self.nodes[np.minimum(at, len(self) - 1)] == source) if len(self) else np.zeros(len(source), bool)
        return (asked, at) if known.all() and len({q for q, _ in asked}) == len(asked) else None

    def in_waves(self, asked: list[tuple[int, int]], at: np.ndarray, run: Callable[[np.ndarray], np.ndarray], signed: bool = False) -> DataFrame:
        """(query_id, source, node, p) of ``run`` (vectors of the sources' indicators to estimates), as many queries at a time as DENSE_BYTES allows."""
        spark, out = self.blocks.sparkSession, None
        waves = -(-len(asked) // max(1, DENSE_BYTES // (8 * max(1, len(self)))))
        size = -(-len(asked) // max(1, waves))
        for lo in range(0, len(asked), max(1, size)):
            # The values of a node lie together, as the products read them.
            start = np.zeros((len(self), len(at[lo : lo + size]))).T
            start[np.arange(len(start)), at[lo : lo + size]] = 1.0
            one = self.rows(asked[lo : lo + size], run(start), signed)
            out = one if out is None else out.unionByName(one)
        return spark.createDataFrame([], "query_id long, source long, node long, p double") if out is None else out

    def rows(self, asked: list[tuple[int, int]], p: np.ndarray, signed: bool = False) -> DataFrame:
        """(query_id, source, node, p) where p > 0, or p <> 0 if ``signed``, written by the executors."""
        spark, parts = self.blocks.sparkSession, max(1, p.size // 200_000)
        sent = spark.sparkContext.broadcast((self.nodes, p))

        def emit(batches):
            nodes, p = sent.value
            for b in batches:
                for part in b.column(0).to_pylist():
                    for (q, s), row in zip(asked, p, strict=True):
                        mine, ids = row[part::parts], nodes[part::parts]
                        keep = mine != 0 if signed else mine > 0
                        m = int(keep.sum())
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(m, q)), pa.array(np.full(m, s)), pa.array(ids[keep]), pa.array(mine[keep])], names=["query_id", "source", "node", "p"])

        out = materialize(spark.range(0, parts, 1, min(parts, spark.sparkContext.defaultParallelism)).mapInArrow(emit, "query_id long, source long, node long, p double"), "dense-p")
        sent.destroy()
        return out

    def power(self, y: np.ndarray, alpha: float, iterations: int) -> np.ndarray:
        """What of the mass ``y`` (used up) has stopped after so many products."""
        y = np.ascontiguousarray(y.T)
        p = np.memmap(tempfile.TemporaryFile(), float, "w+", shape=y.shape)  # touched once a product, so not kept in memory
        p[:] = y
        for _ in range(iterations):
            y *= self.share[:, None]
            arrived = self.sums(y)
            y.fill(0.0)
            for to, got in arrived:
                y[to] = got
            y *= 1 - alpha
            p += y
        p *= alpha
        return np.asarray(p.T)

    def push(self, r: np.ndarray, cfg: PushConfig, steps: list[int]) -> np.ndarray:
        """The synchronous push (weighted threshold, dangling mass dropped); ``steps`` gets the rows pushed in each superstep added."""
        if cfg.threshold != "weighted" or cfg.dangling != "drop" or cfg.schedule != "synchronous":
            raise ValueError("the dense vectors take the synchronous schedule, the weighted threshold and dangling='drop'")
        # Pages of zeros take no memory until they are written.
        start, limit = np.flatnonzero(r.any(axis=0)), (cfg.eps * self.wdeg)[:, None]
        first, r, p = r.T[start], np.zeros(r.T.shape), np.zeros(r.T.shape)
        r[start] = first
        for step in range(cfg.max_supersteps + 1):
            hot = r > limit
            pushed = int(hot.sum())
            if not pushed:
                return p.T
            steps += [0] * (step + 1 - len(steps))
            steps[step] += pushed
            at = np.flatnonzero(hot.any(axis=1))
            mass = np.where(hot[at], r[at], 0.0)
            r[hot] = 0.0
            p[at] += cfg.alpha * mass
            mass *= self.share[at, None]
            for to, got in self.sums(mass, at):
                r[to] += (1 - cfg.alpha) * got
        raise RuntimeError(f"rows still pass the threshold after {cfg.max_supersteps} supersteps")
