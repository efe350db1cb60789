"""Near-duplicate vectors by an exact metric range join.

Vectors are compared by cosine within a label. The angle is a metric, so with
radius r = arccos(threshold) a vector y can only have partners at home in the cell of
pivot p if angle(y, p) - angle(y, nearest pivot) <= 2 r and angle(y, p) <= r + the largest
angle of a vector at home there: it is replicated to those cells, and every cell joins independently.
Pivots are far apart vectors of a bounded sample, chosen for each label; their number is
the one at which the sample has the fewest pairs to compare, so vectors without clusters
stay in one cell and are not replicated in vain. In a cell, vectors whose angles to the pivot differ by more than r are
not compared: it is cut into bands of width r, and bands into blocks. Links are counted in the cell that is
a vector's home, where all its partners are. Equal vectors of a label are one
class before the join; a block sends out
counts and a spanning forest, never its pairs.

Defined results: null vectors or labels, zero vectors, vectors with null, NaN or
infinite components link with nothing; vectors of different lengths never link;
ties in component ids go to the smallest vec_id; an empty table gives an empty
result; repeated rows of one vec_id count as separate vectors; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, forest, stored, table, union

#: Vectors of a block; vectors of the sample that pivots are chosen from, and most bytes of it.
BLOCK, SAMPLE, SAMPLE_BYTES = 2048, 8192, 64 << 20
#: Sampled vectors from which on a label gets pivots, and the share of pairs that more pivots have to leave.
LEAST, GAIN = 32, 0.8


def unit(vectors: np.ndarray) -> np.ndarray:
    return vectors / np.linalg.norm(vectors, axis=1, keepdims=True)


def _matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return flat.reshape(len(column), -1)


def classes(vectors: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", label: str = "label") -> DataFrame:
    """(cls, copies, label, embedding): distinct comparable vectors, named by their smallest id."""
    e = F.col(embedding).cast("array<double>")
    usable = F.col(label).isNotNull() & e.isNotNull() & F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))) & F.exists(e, lambda x: x != 0)
    rows = vectors.where(usable).select(F.col(vec_id).alias("vec_id"), F.col(label).alias("label"), F.transform(e, lambda x: x + F.lit(0.0)).alias("embedding"))
    return rows.groupBy("label", "embedding").agg(F.min("vec_id").alias("cls"), F.count(F.lit(1)).alias("copies"))


def _angles(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.arccos(np.clip(x @ y.T, -1, 1))


def choose_pivots(x: np.ndarray, radius: float) -> np.ndarray:
    """Indices of the pivots of a sample: far apart ones, as many as leave the fewest pairs to compare."""
    most = max(1, len(x) // 8)
    picked = [0]
    far = _angles(x, x[:1])
    while len(picked) < most:
        gap = far.min(axis=1)
        nxt = int(gap.argmax())
        if gap[nxt] <= radius:
            break
        picked.append(nxt)
        far = np.hstack((far, _angles(x, x[nxt : nxt + 1])))
    best, least, k = 1, float(len(x)) ** 2, 2
    while k <= len(picked):
        near = far[:, :k].argmin(axis=1)
        home = np.bincount(near, minlength=k)
        own = far[np.arange(len(x)), near]
        cover = np.array([own[near == c].max(initial=-1.0) for c in range(k)])
        held = ((far[:, :k] - own[:, None] <= 2 * radius) & (far[:, :k] <= cover + radius)).sum(axis=0)
        pairs = float((home * held).sum()) + 16.0 * held.sum()  # a replica costs about as much as some comparisons
        if pairs < GAIN * least:
            best, least = k, pairs
        k *= 2
    return np.array(picked[:best])


def _pivots(items: DataFrame, radius: float) -> dict[tuple, np.ndarray]:
    """(label, dim) -> pivots; labels of few vectors have none and are one cell."""
    per_row = 8 * max(1, items.agg(F.max("dim")).first()[0] or 1) + 64
    cap = min(SAMPLE, SAMPLE_BYTES // per_row)
    share = min(1.0, cap / max(1, items.count()))
    rows = items.where(F.pmod(F.xxhash64("cls", F.lit(5)), F.lit(1 << 30)) < int(share * (1 << 30))).select("label", "dim", "embedding", "cls").collect()
    by: dict[tuple, list] = {}
    for r in sorted(rows, key=lambda r: r["cls"]):
        by.setdefault((r["label"], r["dim"]), []).append(r["embedding"])
    return {k: unit(np.array(v))[choose_pivots(unit(np.array(v)), radius)] for k, v in by.items() if len(v) >= LEAST}


def _placed(items: DataFrame, pivots: dict[tuple, np.ndarray], radius: float, cover: dict[tuple, np.ndarray] | None) -> DataFrame:
    """Rows (cls, copies, label, dim, embedding, cell, angle, home): homes alone without ``cover``, else homes and replicas."""
    shared = items.sparkSession.sparkContext.broadcast((pivots, cover))
    schema = items.schema.simpleString()[7:-1].replace(":", " ").replace(",", ", ") + ", cell int, angle double, home boolean"

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            known, reach = shared.value
            labels, dims = (batch.column(c).to_pylist() for c in ("label", "dim"))
            groups: dict[tuple, list[int]] = {}
            for i, key in enumerate(zip(labels, dims, strict=True)):
                groups.setdefault(key, []).append(i)
            for key, rows in groups.items():
                mine = batch.take(pa.array(rows))
                p = known.get(key)
                if p is None:
                    row, cell, angle, home = np.arange(len(rows)), np.zeros(len(rows)), np.zeros(len(rows)), np.ones(len(rows), bool)
                else:
                    a = _angles(unit(_matrix(mine.column("embedding"))), p)
                    near = a.argmin(axis=1)
                    own = a[np.arange(len(rows)), near]
                    if reach is None:
                        row, cell = np.arange(len(rows)), near
                    else:
                        row, cell = np.nonzero((a - own[:, None] <= 2 * radius + 1e-9) & (a <= reach[key] + radius + 1e-9))
                    angle, home = a[row, cell], cell == near[row]
                kept = mine.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([*kept.columns, pa.array(cell.astype(np.int32)), pa.array(angle), pa.array(home)], names=[*batch.schema.names, "cell", "angle", "home"])

    return items.mapInArrow(run, schema)


def _covered(items: DataFrame, pivots: dict[tuple, np.ndarray], radius: float) -> DataFrame:
    """The homes and replicas of all vectors; the largest angles at home come from a first pass."""
    far = _placed(items, pivots, radius, None).groupBy("label", "dim", "cell").agg(F.max("angle").alias("far")).collect()  # a row a pivot
    cover = {k: np.full(len(p), -10.0) for k, p in pivots.items()}
    for r in far:
        if (r["label"], r["dim"]) in cover:
            cover[r["label"], r["dim"]][r["cell"]] = r["far"]
    return _placed(items, pivots, radius, cover)


def _banded(cells: DataFrame, radius: float) -> DataFrame:
    """A row for every band of its cell that a vector is compared in: as one that asks (at home) or as a partner."""
    band = F.floor(F.col("angle") / F.lit(radius)).cast("int")
    keep = ["label", "dim", "cell", "cls", "copies", "embedding"]
    asks = cells.where("home").select(*keep, band.alias("band"), F.lit(True).alias("asks"))
    return asks.unionByName(cells.select(*keep, F.explode(F.array(band - 1, band, band + 1)).alias("band"), F.lit(False).alias("asks")))


_BAND = ["label", "dim", "cell", "band"]


def _sizes(banded: DataFrame) -> DataFrame:
    """(band, homes, others): bands with vectors that ask."""
    homes = F.sum(F.col("asks").cast("long"))
    return banded.groupBy(*_BAND).agg(homes.alias("homes"), (F.count(F.lit(1)) - homes).alias("others")).where("homes > 0")


def _blocks(banded: DataFrame) -> DataFrame:
    """A row for each pair of a block that asks (i) and a block of partners (j) of a band."""
    sizes = _sizes(banded).select(*_BAND, F.ceil(F.col("homes") / BLOCK).cast("int").alias("ni"), F.ceil(F.col("others") / BLOCK).cast("int").alias("nj"))
    rows = banded.join(sizes, _BAND)
    own = F.xxhash64("cls")
    mine = F.when(F.col("asks"), F.pmod(own, F.col("ni"))).otherwise(F.pmod(own, F.col("nj"))).cast("int")
    rows = rows.withColumn("own", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.when(F.col("asks"), F.col("nj")).otherwise(F.col("ni")) - 1)))
    return rows.select(*_BAND, "cls", "copies", "embedding", "asks", F.when(F.col("asks"), F.col("own")).otherwise(F.col("other")).alias("i"), F.when(F.col("asks"), F.col("other")).otherwise(F.col("own")).alias("j"))


def work(vectors: DataFrame, threshold: float = 0.93) -> DataFrame:
    """(label, dim, classes, pivots, replicas, pairs): what the join does for each label; replicas count homes."""
    radius = float(np.arccos(threshold))
    items = stored(classes(vectors).withColumn("dim", F.size("embedding")), "vector-classes")
    pivots = _pivots(items, radius)
    cells = stored(_covered(items, pivots, radius), "vector-cells")
    per = cells.groupBy("label", "dim").agg(F.sum(F.col("home").cast("long")).alias("classes"), F.countDistinct("cell").alias("pivots"), F.count(F.lit(1)).alias("replicas"))
    pairs = _sizes(_banded(cells, radius)).groupBy("label", "dim").agg(F.sum(F.col("homes") * F.col("others")).alias("pairs"))
    return per.join(pairs, ["label", "dim"])


def near_duplicates(vectors: DataFrame, threshold: float = 0.93) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row."""
    radius = float(np.arccos(threshold))
    items = stored(classes(vectors).withColumn("dim", F.size("embedding")), "vector-classes")
    cells = stored(_covered(items, _pivots(items, radius), radius), "vector-cells")
    blocks = _blocks(_banded(cells, radius))

    def compare(group: pa.Table) -> pa.Table:
        asks = group.column("asks").to_numpy()
        cls, copies = group.column("cls").to_numpy(), group.column("copies").to_numpy()
        x = unit(_matrix(group.column("embedding")))
        a, b = np.flatnonzero(asks), np.flatnonzero(~asks)
        if not len(a) or not len(b):
            return pa.table({"cls": pa.array([], pa.int64()), "links": pa.array([], pa.int64()), "low": pa.array([], pa.int64())})
        near = (x[a] @ x[b].T >= threshold) & (cls[a][:, None] != cls[b][None, :])
        links = near @ copies[b]
        # Forest over the group's classes: label 0..m-1 by class.
        names, at = np.unique(cls, return_inverse=True)
        rows, cols = np.nonzero(near) if near.sum() <= 4 * len(names) else (None, None)
        if rows is None:
            full = np.zeros((len(names), len(names)), bool)
            full[np.ix_(at[a], at[b])] = near
            lab = forest(full | full.T)
        else:
            lab = union(len(names), at[a][rows], at[b][cols])
        low = names[lab]
        asked = np.zeros(len(names), np.int64)
        asked[at[a]] = links
        keep = (asked > 0) | (low != names)
        return pa.table({"cls": names[keep], "links": asked[keep], "low": low[keep]})

    out = stored(blocks.groupBy(*_BAND, "i", "j").applyInArrow(compare, "cls long, links long, low long"), "vector-links")
    counts = out.groupBy(F.col("cls").alias("__c")).agg(F.sum("links").alias("__links"))
    comps = components(out.where("cls <> low"), "cls", "low", "vector-components").select(F.col("node").alias("__n"), F.col("component").alias("__comp"))
    e = F.col("embedding").cast("array<double>")
    base = vectors.select(F.col("vec_id"), F.col("label"), F.transform(e, lambda x: x + F.lit(0.0)).alias("embedding"))
    named = base.join(items.select(F.col("label").alias("__l"), F.col("embedding").alias("__e"), F.col("cls").alias("__cls"), "copies"), (F.col("label") == F.col("__l")) & (F.col("embedding") == F.col("__e")), "left")
    named = named.join(counts, F.col("__cls") == F.col("__c"), "left").join(comps, F.col("__cls") == F.col("__n"), "left")
    comp = F.coalesce("__comp", "__cls", F.col("vec_id")).cast("long")
    links = F.coalesce("copies", F.lit(1)) - 1 + F.coalesce("__links", F.lit(0))
    return named.select("vec_id", links.cast("long").alias("n_links"), comp.alias("component_id"), F.coalesce(F.col("vec_id") == comp, F.lit(True)).alias("kept"))


def op7_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label"))


ORACLE_SQL = r"""
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(CAST(embedding AS DOUBLE[]), lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(CAST(embedding AS DOUBLE[]), lambda x: x <> 0)) > 0
), l AS (
  SELECT x.vec_id AS a, y.vec_id AS b FROM v x JOIN v y ON x.label = y.label AND x.vec_id <> y.vec_id AND len(x.e) = len(y.e) AND list_cosine_similarity(x.e, y.e) >= 0.93
), reach AS (SELECT vec_id AS a, vec_id AS b FROM embeddings UNION SELECT reach.a, l.b FROM reach JOIN l ON reach.b = l.a),
comp AS (SELECT a AS vec_id, min(b) AS component_id FROM reach GROUP BY a),
n AS (SELECT a AS vec_id, count(*) AS c FROM l GROUP BY a)
SELECT vec_id, CAST(coalesce(c, 0) AS BIGINT) AS n_links, component_id, vec_id = component_id AS kept FROM comp LEFT JOIN n USING (vec_id)
"""
