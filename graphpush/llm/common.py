"""Helpers shared by the operators: shared-folder tables, bounded sampling,
Arrow batching and distributed connected components."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Largest id set (rows) that may be broadcast; beyond it joins shuffle.
BROADCAST_IDS = 2_000_000
#: Most edges (16 bytes each) whose components one task finds.
FEW_EDGES = 1_000_000


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share, from ``spark.checkpoint.dir``.

    Only where the session names none and runs on one machine (tests) is a
    temporary folder made and set; a cluster without the setting is an error.
    """
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
        path = tempfile.mkdtemp(prefix="graphpush-")
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to a fresh table in the shared folder and read it back.

    Cuts lineage: a lost executor costs one read, not a recomputation.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Ask Spark to drop the shuffle files of plans that are no longer referenced.

    Spark drops them when the driver's JVM collects their handles. What a listener or a writer has just let go of
    survives one collection, so there are two, each after a second for dropped Python handles to reach the JVM.
    Disk use alone depends on it, no result does.
    """
    for _ in range(2):
        gc.collect()
        time.sleep(1)
        spark.sparkContext._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def unused(df: DataFrame, *names: str) -> list[str]:
    """Names for working columns that no column of ``df`` has in any case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def fold(doc_id: str, parts: int):
    """crc32 of the id's decimal text modulo ``parts``: the fold that held-out rows are defined by."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % parts


def bounded_sample(df: DataFrame, key: str, cap: int) -> DataFrame:
    """About ``cap`` rows of ``df`` chosen by a hash of ``key`` (all rows when there are no more)."""
    n = df.count()
    if n <= cap:
        return df
    share = int(cap / n * (1 << 30))
    return df.where(F.pmod(F.xxhash64(F.col(key), F.lit(77)), F.lit(1 << 30)) < share)


def chunks(texts: list, limit: int) -> Iterator[tuple[int, int]]:
    """Ranges of ``texts`` of about ``limit`` characters each (one text at least)."""
    start, size = 0, 0
    for i, t in enumerate(texts):
        n = len(t) if t is not None else 0
        if i > start and size + n > limit:
            yield start, i
            start, size = i, 0
        size += n
    if start < len(texts):
        yield start, len(texts)


def sliced(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """The same rows in small batches, so that Python objects of few texts live at once."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def map_texts(df: DataFrame, fn: Callable, schema: str, limit: int = 4_000_000) -> DataFrame:
    """``mapInArrow`` over (id columns..., text): ``fn(batch_of_ids, texts)`` gives a dict of columns.

    ``text`` is the last column of ``df``; texts reach ``fn`` in runs of about ``limit`` characters so
    that a worker's memory does not follow the Arrow batch size.
    """
    from pyspark.sql.types import StructType  # noqa: F401
    from pyspark.sql.pandas.types import to_arrow_schema

    spark_schema = df.sparkSession.createDataFrame([], schema).schema
    arrow = to_arrow_schema(spark_schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts = batch.column(batch.num_columns - 1).to_pylist()
            for a, b in chunks(texts, limit):
                ids = [batch.column(i).slice(a, b - a) for i in range(batch.num_columns - 1)]
                out = fn(ids, texts[a:b])
                if out is not None:
                    yield pa.RecordBatch.from_arrays([pa.array(out[f.name], f.type) if not isinstance(out[f.name], pa.Array) else out[f.name].cast(f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(run, schema)


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective scramble of uint64 values (multiply and xor-shift)."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


class Rolling:
    """Polynomial hashes of byte ranges, modulo 2^64 over scrambled bytes.

    ``sums(data)`` gives running sums of which any range's hash is a difference,
    moved to power 0 by the inverse of the base.
    """

    def __init__(self, table: np.ndarray | None = None):
        self.table = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) if table is None else table
        self.base, self.inverse = 0x5851F42D4C957F2D, pow(0x5851F42D4C957F2D, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def _grow(self, n: int) -> None:
        if len(self.up) < n:
            size = 1 << int(n - 1).bit_length()
            with np.errstate(over="ignore"):
                self.up = np.multiply.accumulate(np.r_[np.uint64(1), np.full(size, self.base, np.uint64)])
                self.down = np.multiply.accumulate(np.r_[np.uint64(1), np.full(size, self.inverse, np.uint64)])

    def sums(self, data: np.ndarray) -> np.ndarray:
        self._grow(len(data) + 1)
        out = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(self.table[data] * self.up[: len(data)], out=out[1:])
        return out

    def ranges(self, sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64((sums[end] - sums[start]) * self.down[start] + (end - start).astype(np.uint64))


def forest(linked: np.ndarray) -> np.ndarray:
    """Index of the first node of each node's component, from a symmetric boolean matrix."""
    lab = np.arange(len(linked))
    while True:
        new = np.where(linked, lab[None, :], len(lab)).min(axis=1)
        new = np.minimum(new, lab)
        new = new[new]
        if (new == lab).all():
            return lab
        lab = new


def union(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """First node of each node's component, from edges between nodes 0..n-1."""
    lab = np.arange(n)
    while len(a):
        new = lab.copy()
        low = np.minimum(lab[a], lab[b])
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        np.minimum.at(new, lab[a], low)
        np.minimum.at(new, lab[b], low)
        new = new[new]
        if (new == lab).all():
            break
        lab = new
    return lab


def _few(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Components of the edges of one task."""
    got = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
    if got:
        u, v = (np.concatenate(x) for x in zip(*got, strict=True))
        names, at = np.unique(np.concatenate((u, v)), return_inverse=True)
        low = names[union(len(names), at[: len(u)], at[len(u) :])]
        keep = low != names
        yield pa.RecordBatch.from_arrays([pa.array(names[keep]), pa.array(low[keep])], names=["node", "component"])


def components(edges: DataFrame, a: str, b: str, name: str = "components", few: int = FEW_EDGES) -> DataFrame:
    """Connected components of an undirected edge table.

    Returns (node, component) for every node of an edge whose component's
    smallest node is another one; nodes left out are their own component.
    Up to ``few`` edges, counted first, are settled by one task; beyond that
    large-star and small-star contraction alternate, each round one written table, so the rounds grow with the logarithm of the longest path and no
    neighbourhood is ever gathered in one row.
    """
    spark = edges.sparkSession

    def tidy(df: DataFrame) -> DataFrame:
        return df.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()

    def mark(df: DataFrame):
        r = df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        return r[0], r[1]

    raw = stored(edges.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")), name)
    if raw.count() <= few:
        return stored(raw.coalesce(1).mapInArrow(_few, "node long, component long"), name)
    cur = stored(tidy(raw), name)
    seen = mark(cur)
    while seen[0]:
        both = cur.unionByName(cur.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = tidy(large)
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        cur = stored(tidy(small.unionByName(low.select("u", F.col("m").alias("v")))), name)
        now = mark(cur)
        if now == seen:
            break
        seen = now
    return cur.select(F.col("u").alias("node"), F.col("v").alias("component"))
