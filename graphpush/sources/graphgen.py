"""The synthetic graphs of ``tables.generate`` as a Python data source.

``spark.dataSource.register(GraphDataSource)`` and then
``spark.read.format("graphgen").options(kind="ring", n="1000", seed="0").load()``
gives one row an edge (a < b); every partition draws its own range of nodes.
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.hashing import A, M

KINDS = ("ring", "star", "power_law", "two_cluster")


class NodeRange(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


def targets(kind: str, a: int, n: int, seed: int) -> set[int]:
    """Ends of the edges that node ``a`` draws."""
    if kind == "ring":
        return {(a + 1) % n}
    if kind == "star":
        return {0}
    draws = [(a * 7919 + d * 104729 + seed) * A % M for d in range(1, 5)]
    if kind == "power_law":
        return {int(a * (x / M) * (x / M)) for x in draws} if a else set()
    half = n // 2
    own = {(0 if a < half else half) + x % half for x in draws} if half else set()
    return own | ({half} if a == 0 and half else set())


class EdgeReader(DataSourceReader):
    def __init__(self, kind: str, n: int, seed: int, parts: int):
        self.kind, self.n, self.seed, self.parts = kind, n, seed, parts

    def partitions(self) -> list[NodeRange]:
        cuts = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [NodeRange(a, b) for a, b in zip(cuts, cuts[1:], strict=False) if a < b]

    def read(self, partition: NodeRange):
        if partition is None:
            return
        for a in range(partition.low, partition.high):
            for b in sorted(targets(self.kind, a, self.n, self.seed) - {a}):
                lo, hi = min(a, b), max(a, b)
                yield lo, hi, ((lo * 7919 + hi * 104729 + 11) * A % M % 1000 + 1) / 1000.0


class GraphDataSource(DataSource):
    """Options: kind, n (nodes), seed, partitions. An edge that both its ends draw comes twice."""

    @classmethod
    def name(cls) -> str:
        return "graphgen"

    def schema(self) -> str:
        return "src long, dst long, w double"

    def reader(self, schema) -> EdgeReader:
        kind, n = self.options.get("kind", "ring"), int(self.options.get("n", "0"))
        if kind not in KINDS:
            raise ValueError(f"kind must be one of {KINDS}")
        return EdgeReader(kind, n, int(self.options.get("seed", "0")), int(self.options.get("partitions", "8")))
