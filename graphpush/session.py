"""Session helpers: the shared folder and materialised tables."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; a temporary one only where a session on one machine names none."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
        path = tempfile.mkdtemp(prefix="graphpush-")
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


def materialize(df: DataFrame, name: str = "table") -> DataFrame:
    """Write ``df`` once to the shared folder and go on from the files: lineage ends here."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def in_few_tasks(df: DataFrame) -> DataFrame:
    """A written table in as many tasks as there are cores: what each sums by key before a shuffle shrinks, as a key's rows lie in all files."""
    return df.coalesce(df.sparkSession.sparkContext.defaultParallelism)


def release(spark: SparkSession) -> None:
    """Ask Spark to drop the shuffle files of plans no longer referenced: it does so when the driver's JVM has collected their
    handles, which takes two collections. Disk use alone depends on it, no result does.
    """
    for _ in range(2):
        gc.collect()
        time.sleep(1)
        spark.sparkContext._jvm.System.gc()


def bucketed(df: DataFrame, name: str, *keys: str, buckets: int | None = None) -> DataFrame:
    """Write ``df`` once as a table in the warehouse, hashed into buckets by ``keys`` and sorted within: joins and
    groupings on the keys leave it where it is. As many buckets as the session has shuffle partitions, unless said.
    """
    spark = df.sparkSession
    n = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    table = f"{name.replace('-', '_')}_{uuid.uuid4().hex}"
    df.repartition(n, *keys).write.bucketBy(n, *keys).sortBy(*keys).saveAsTable(table)
    return spark.table(table)
