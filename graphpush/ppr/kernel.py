"""Numpy kernels over compressed rows: frontier push of one query, and the one-node-at-a-time order."""

from __future__ import annotations

import heapq
from collections import deque

import numpy as np


class Csr:
    """Index pointers, neighbours, weights and weighted degrees of n nodes."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, w: np.ndarray):
        self.nodes = np.unique(np.concatenate((src, dst)))
        a, b = np.searchsorted(self.nodes, src), np.searchsorted(self.nodes, dst)
        order = np.lexsort((b, a))
        self.nbr, self.w = b[order], w[order]
        self.ptr = np.r_[0, np.cumsum(np.bincount(a, minlength=len(self.nodes)))]
        self.wdeg = np.bincount(a, w, minlength=len(self.nodes))

    def __len__(self) -> int:
        return len(self.nodes)

    def nbytes(self) -> int:
        return self.nodes.nbytes + self.nbr.nbytes + self.w.nbytes + self.ptr.nbytes + self.wdeg.nbytes


class Scratch:
    """Residual and estimate arrays reused between queries; only touched entries are reset."""

    def __init__(self, n: int):
        self.p, self.r = np.zeros(n), np.zeros(n)


def arcs_of(g: Csr, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the nodes' arcs, and the number of each node's."""
    begin = g.ptr[nodes]
    count = g.ptr[nodes + 1] - begin
    ends = np.cumsum(count)
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total) + np.repeat(begin - ends + count, count), count


def sums_at(to: np.ndarray, value: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct targets in order and the sum at each: by counting over all n when the values are many, by sorting when few."""
    if 8 * len(to) >= n:
        every = np.bincount(to, value, minlength=n)
        hit = np.flatnonzero(every)
        return hit, every[hit]
    hit, back = np.unique(to, return_inverse=True)
    return hit, np.bincount(back, value, minlength=len(hit))


def frontier_push(g: Csr, source: int, alpha: float, eps: float, scratch: Scratch, dangling: str = "drop"):
    """(touched nodes, p, r, supersteps, arcs, pushes). Work follows the touched neighbourhood, not n."""
    p, r, n = scratch.p, scratch.r, len(g)
    r[source] = 1.0
    touched = [np.array([source])]
    front, steps, arcs, pushes = touched[0], 0, 0, 0
    front = front[r[front] > eps * g.wdeg[front]]
    while len(front):
        mass = r[front]
        r[front] = 0.0
        p[front] += alpha * mass
        pushes += len(front)
        live, m = front, mass
        dead = g.wdeg[front] <= 0
        back = 0.0
        if dead.any():
            live, m = front[~dead], mass[~dead]
            if dangling == "self":
                p[front[dead]] += (1 - alpha) * mass[dead]
            elif dangling == "source":
                back = float(((1 - alpha) * mass[dead]).sum())
        at, count = arcs_of(g, live)
        to, got = sums_at(g.nbr[at], np.repeat((1 - alpha) * m / g.wdeg[live], count) * g.w[at], n)
        r[to] += got
        if back:
            r[source] += back
            to = np.union1d(to, [source])
        touched.append(to)
        front = to[r[to] > eps * g.wdeg[to]]
        steps, arcs = steps + 1, arcs + len(at)
    if sum(map(len, touched)) >= n:
        mark = np.zeros(n, bool)
        for t in touched:
            mark[t] = True
        seen = np.flatnonzero(mark)
    else:
        seen = np.unique(np.concatenate(touched))
    res = seen, p[seen].copy(), r[seen].copy(), steps, arcs, pushes
    p[seen] = r[seen] = 0.0
    return res


def push_one_by_one(g: Csr, source: int, alpha: float, eps: float, order: str = "max_ratio"):
    """(p, r, pushes): a single node at a time, largest residual per degree first or first in first out."""
    p, r, pushes = np.zeros(len(g)), np.zeros(len(g)), 0
    r[source] = 1.0

    def over(v: int) -> bool:
        return r[v] > eps * g.wdeg[v]

    def ratio(v: int) -> float:
        return r[v] / g.wdeg[v] if g.wdeg[v] > 0 else float("inf")

    heap, queue, queued = [(-ratio(source), source)], deque([source]), {source}
    while heap if order == "max_ratio" else queue:
        if order == "max_ratio":
            k, v = heapq.heappop(heap)
            if -k != ratio(v):
                continue  # an older entry
        else:
            v = queue.popleft()
            queued.discard(v)
        if not over(v):
            continue
        m, r[v] = r[v], 0.0
        p[v] += alpha * m
        pushes += 1
        if g.wdeg[v] <= 0:
            continue
        for i in range(g.ptr[v], g.ptr[v + 1]):
            u = int(g.nbr[i])
            r[u] += (1 - alpha) * m * g.w[i] / g.wdeg[v]
            if over(u):
                if order == "max_ratio":
                    heapq.heappush(heap, (-ratio(u), u))
                elif u not in queued:
                    queue.append(u)
                    queued.add(u)
    return p, r, pushes


def solve(g: Csr, sources: np.ndarray, alpha: float) -> np.ndarray:
    """Exact vectors (one row a source) by a dense linear solve; dangling mass is dropped."""
    n = len(g)
    t = np.zeros((n, n))
    a = np.repeat(np.arange(n), np.diff(g.ptr))
    np.add.at(t, (a, g.nbr), g.w)
    t /= np.where(g.wdeg > 0, g.wdeg, 1)[:, None]
    return np.linalg.solve((np.eye(n) - (1 - alpha) * t).T, alpha * np.eye(n)[:, sources]).T
