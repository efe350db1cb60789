"""Deterministic arithmetic that any SQL engine reproduces: weights, orders, shards, walks."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Modulus and multipliers of the linear congruences.
M, A = 2147483647, 48271


def hash_weight(a: Column, b: Column) -> Column:
    """Endpoint-symmetric weight in {0.001, ..., 1.000}."""
    lo, hi = F.least(a, b), F.greatest(a, b)
    return ((((lo * 7919 + hi * 104729 + 11) * A) % M % 1000) + 1).cast("double") / F.lit(1000.0)


def node_order(node: Column) -> Column:
    """Reduced first, so that 62-bit ids do not overflow."""
    return ((node % M) * A) % M


def scrambled(node: Column) -> Column:
    """Two rounds, as one keeps the low bits of small ids: multiples of 4 would all meet in one of 4 shards."""
    return (node_order(node) * A) % M


def shard_of(node: Column, k: int) -> Column:
    return (scrambled(node) % k).cast("int")


def walk_hash(walk: Column, step: Column, seed: int) -> Column:
    h = (walk * 7919 + step * 104729 + seed) % M
    return ((h * A) % M * A) % M


def pack(shard: Column, local: Column) -> Column:
    """(shard, local) as one number, the shard in the high 32 bits."""
    return F.shiftleft(shard.cast("long"), 32).bitwiseOR(local.cast("long"))


def unpack(address: Column) -> tuple[Column, Column]:
    return F.shiftright(address, 32).cast("int"), address.bitwiseAND(F.lit(0xFFFFFFFF)).cast("int")
