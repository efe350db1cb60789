"""Fixed schemas, asserted at public functions."""

from __future__ import annotations

from pyspark.sql import DataFrame

EDGES = {"src": "bigint", "dst": "bigint", "w": "double"}
QUERIES = {"query_id": "bigint", "source": "bigint"}
ASSIGNMENT = {"node": "bigint", "shard_id": "int", "local_id": "int"}


def expect(df: DataFrame, schema: dict[str, str], what: str) -> DataFrame:
    """``df`` reduced to the columns of ``schema``; raises where one is missing or has another type."""
    have = dict(df.dtypes)
    bad = {c: have.get(c) for c, t in schema.items() if have.get(c) != t}
    if bad:
        raise TypeError(f"{what}: expected {schema}, found {bad}")
    return df.select(*schema)
