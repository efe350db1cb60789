"""Frontier-synchronous forward push for a batch of queries.

State rows are (query, address, weighted degree, residual); the frontier is the
rows whose residual passes the threshold when they are produced. A superstep
settles and spreads the frontier by one join with the adjacency and merges the
messages with the rest by one aggregation on (query, address). Each step's
state is a written table, which also is the record of what settled.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..graph.store import GraphStore
from ..session import materialize
from .config import PushConfig

KEY = ["query_id", "shard_id", "local_id"]


@dataclass
class PushResult:
    store: GraphStore
    queries: DataFrame
    config: PushConfig
    settled: DataFrame
    residual: DataFrame
    steps: list[dict] = field(default_factory=list)

    def _named(self, df: DataFrame) -> DataFrame:
        return df.join(self.store.assignment, ["shard_id", "local_id"])

    def estimates(self) -> DataFrame:
        """(query_id, source, node, p) of every node with an estimate above 0."""
        p = self.settled.groupBy(*KEY).agg(F.sum("gain").alias("p"))
        return self._named(p).join(self.queries.select("query_id", "source"), "query_id").select("query_id", "source", "node", "p")

    def residuals(self) -> DataFrame:
        return self._named(self.residual).select("query_id", "node", "wdeg", "r")

    def bounds(self) -> DataFrame:
        """lo <= exact <= hi, for graphs whose weighted degree is stationary (symmetric ones)."""
        deg = self.store.adjacency.where("chunk = 0").select("node", "wdeg")
        return self.estimates().join(deg, "node").select("query_id", "node", F.col("p").alias("lo"), (F.col("p") + self.config.eps * F.col("wdeg")).alias("hi"))

    def trace(self) -> DataFrame:
        spark = self.queries.sparkSession
        cols = ["step", "hot_rows", "arcs", "local_rows", "remote_rows", "requests", "rows"]
        rows = [tuple(int(s[c]) for c in cols) + (float(s["hot_wdeg"]), float(s["residual_mass"]), float(s["seconds"])) for s in self.steps]
        return spark.createDataFrame(rows, ", ".join(f"{c} long" for c in cols) + ", hot_wdeg double, residual_mass double, seconds double")


def passes(r: Column, wdeg: Column, deg: Column, cfg: PushConfig) -> Column:
    """The activation test, strictly above the threshold."""
    unit = {"weighted": wdeg, "count": deg.cast("double"), "absolute": F.lit(1.0)}[cfg.threshold]
    return r > F.lit(cfg.eps) * unit


def initial_state(store: GraphStore, queries: DataFrame, cfg: PushConfig) -> DataFrame:
    """One row a query: residual 1 at the source."""
    q = store.locate(queries)
    return q.select(*KEY, F.col("shard_id").alias("home"), "wdeg", "deg", F.lit(1.0).alias("r")).withColumn("hot", passes(F.col("r"), F.col("wdeg"), F.col("deg"), cfg)).withColumn("frozen", F.lit(False))


def pop(state: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(frontier, rest) by the flag that was set when the rows were produced."""
    return state.where("hot"), state.where("NOT hot")


def spread(frontier: DataFrame, store: GraphStore, cfg: PushConfig, few: int | None = None) -> DataFrame:
    """Messages (query, address, home, wdeg, deg, r) that the frontier, of at most ``few`` rows if given, sends along its arcs."""
    share = (F.lit(1 - cfg.alpha) * F.col("r") / F.col("wdeg")).alias("share")
    front = frontier.where("wdeg > 0").select(*KEY, "home", share)

    def replies(part: DataFrame) -> DataFrame:
        if cfg.fetch in ("batch", "single"):
            arcs = store.exploded()
            return part.join(arcs, ["shard_id", "local_id"]).select("query_id", "home", "share", F.struct("nbr_local", "nbr_shard", "nbr_w", "nbr_wdeg").alias("x"))
        got = store.neighbors(part, few)
        return got.select("query_id", "home", "share", F.inline(F.arrays_zip("nbr_local", "nbr_shard", "nbr_w", "nbr_wdeg"))).select("query_id", "home", "share", F.struct("nbr_local", "nbr_shard", "nbr_w", "nbr_wdeg").alias("x"))

    if cfg.fetch == "overlap" and few is None:
        got = replies(front.where("shard_id = home")).unionByName(replies(front.where("shard_id <> home")))
    else:
        got = replies(front)
    return got.select("query_id", F.col("x.nbr_shard").alias("shard_id"), F.col("x.nbr_local").alias("local_id"), "home", F.col("x.nbr_wdeg").alias("wdeg"), (F.col("share") * F.col("x.nbr_w")).alias("r"))


def settle(frontier: DataFrame, step: int, cfg: PushConfig) -> DataFrame:
    gain = F.when((F.col("wdeg") <= 0) & F.lit(cfg.dangling == "self"), F.col("r")).otherwise(F.lit(cfg.alpha) * F.col("r"))
    return frontier.select(*KEY, F.lit(step).alias("step"), gain.alias("gain"))


def _back_to_source(frontier: DataFrame, start: DataFrame, cfg: PushConfig) -> DataFrame:
    lost = frontier.where("wdeg <= 0").groupBy("query_id").agg(F.sum(F.lit(1 - cfg.alpha) * F.col("r")).alias("r"))
    return lost.join(start.select("query_id", "shard_id", "local_id", "home", "wdeg"), "query_id").select(*KEY, "home", "wdeg", "r")


def merge(rest: DataFrame, messages: DataFrame, store: GraphStore, cfg: PushConfig) -> DataFrame:
    """The next state: one aggregation by (query, address); the flag is set where the residual lands."""
    cols = [*KEY, "home", "wdeg", "r", "frozen"]
    both = rest.select(*cols).unionByName(messages.withColumn("frozen", F.lit(False)).select(*cols))
    out = both.groupBy(*KEY).agg(F.max("home").alias("home"), F.max("wdeg").alias("wdeg"), F.sum("r").alias("r"), F.max("frozen").alias("frozen"))
    if cfg.threshold == "count":
        out = out.join(store.degrees().select("shard_id", "local_id", "deg"), ["shard_id", "local_id"])
    else:
        out = out.withColumn("deg", F.lit(0).cast("long"))
    return out.withColumn("hot", passes(F.col("r"), F.col("wdeg"), F.col("deg"), cfg)).select(*KEY, "home", "wdeg", "deg", "r", "hot", "frozen")


def _written(df: DataFrame, store: GraphStore) -> tuple[DataFrame, dict]:
    """Materialise a state; its counters are observed by the same job."""
    seen = Observation()
    hot = F.col("hot")
    df = df.observe(
        seen, F.count(F.lit(1)).alias("rows"), F.sum(hot.cast("long")).alias("hot_rows"), F.sum("r").alias("residual_mass"), F.sum(F.when(hot, F.col("wdeg"))).alias("hot_wdeg"),
        F.sum((hot & (F.col("shard_id") == F.col("home"))).cast("long")).alias("local_rows"), F.sum((hot & (F.col("shard_id") != F.col("home"))).cast("long")).alias("remote_rows"),
    )
    out = materialize(df, "state")
    return out, {k: v or 0 for k, v in seen.get.items()}


def forward_push(store: GraphStore, queries: DataFrame, cfg: PushConfig = PushConfig(), count_arcs: bool = False) -> PushResult:
    """Push until no residual passes its threshold. Raises after ``max_supersteps`` instead of stopping short."""
    start, now = _written(initial_state(store, queries, cfg), store)
    state, settled, steps, step = start, [], [], 0
    while now["hot_rows"]:
        if step >= cfg.max_supersteps:
            raise RuntimeError(f"{now['hot_rows']} rows still pass the threshold after {step} supersteps")
        began = time.time()
        row = now | {"step": step, "arcs": 0, "requests": 0}
        hot, rest = pop(state)
        few = int(now["hot_rows"]) if cfg.fetch == "compress" and now["hot_rows"] <= cfg.small_frontier_rows else None
        if count_arcs:
            deg = store.adjacency.select("shard_id", "local_id", F.size("nbr_w").alias("arcs"))
            row["arcs"] = hot.join(deg, ["shard_id", "local_id"]).agg(F.sum("arcs")).first()[0] or 0
            row["requests"] = hot.where("shard_id <> home").select("home", "shard_id").distinct().count()
        if cfg.schedule == "local_first":
            front, held = hot.where("shard_id = home"), hot.where("shard_id <> home").withColumn("frozen", F.lit(True)).unionByName(rest)
            settled.append(settle(front, step, cfg))
            mid = merge(held, _messages(front, start, store, cfg, few), store, cfg)
            mid, _ = _written(mid, store)
            front, rest, few = mid.where("frozen"), mid.where("NOT frozen"), None
        else:
            front = _single(hot, cfg) if cfg.fetch == "single" else hot
            if cfg.fetch == "single":
                front = materialize(front, "single")
                rest = state.join(front.select(*KEY), KEY, "left_anti")
        settled.append(settle(front, step, cfg))
        state, now = _written(merge(rest, _messages(front, start, store, cfg, few), store, cfg), store)
        row["seconds"] = time.time() - began
        steps.append(row)
        step += 1
    empty = settle(start.where("false"), 0, cfg)
    for s in settled:
        empty = empty.unionByName(s)
    return PushResult(store, queries, cfg, empty, state.where("r > 0"), steps)


def _messages(front: DataFrame, start: DataFrame, store: GraphStore, cfg: PushConfig, few: int | None = None) -> DataFrame:
    out = spread(front, store, cfg, few)
    return out.unionByName(_back_to_source(front, start, cfg)) if cfg.dangling == "source" else out


def _single(hot: DataFrame, cfg: PushConfig) -> DataFrame:
    """One frontier row a query: the largest residual per degree, ties by address."""
    ratio = F.when(F.col("wdeg") > 0, F.col("r") / F.col("wdeg")).otherwise(F.lit(float("inf")))
    first = hot.groupBy("query_id").agg(F.max(F.struct(ratio.alias("x"), (-F.col("shard_id")).alias("s"), (-F.col("local_id")).alias("l"))).alias("m"))
    first = first.select("query_id", (-F.col("m.s")).alias("shard_id"), (-F.col("m.l")).alias("local_id"))
    return hot.join(first, KEY, "left_semi")
