"""Hashes that place nodes and order samples; the SQL forms beside them give the same values."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def owner(node: Column, n: int, how: str = "mult") -> Column:
    """Owner of a node among ``n`` machines, computed on the fly.

    "mult" scales the high bits of a multiplicative hash (id reduced to 31 bits first, so nothing overflows); "xx" is xxhash64 modulo n.
    """
    if how == "xx":
        return F.pmod(F.xxhash64(node), F.lit(n)).cast("int")
    product = F.pmod(F.pmod(node.cast("long"), F.lit(2**31)) * F.lit(2654435761), F.lit(2**32))
    return F.shiftright(product * F.lit(n), 32).cast("int")


def owner_sql(node: str, n: int) -> str:
    return f"cast((((({node}) % 2147483648) * 2654435761 % 4294967296) * {n}) >> 32 as int)"


def priority(seed: int, hop: int, *ids: Column) -> Column:
    """Random order shared with SQL: md5 of seed, hop and ids."""
    return F.md5(F.concat_ws("-", F.lit(str(seed)), F.lit(str(hop)), *[i.cast("string") for i in ids]))


def priority_sql(seed: int, hop: int, *ids: str) -> str:
    return "md5(" + " || '-' || ".join([f"'{seed}-{hop}'", *[f"cast({i} as varchar)" for i in ids]]) + ")"


def dyadic(node: Column, dim: Column) -> Column:
    """A pseudo-random multiple of 1/16 in [-1, 1) from two integers."""
    return (F.pmod(F.pmod(node.cast("long"), F.lit(1_000_003)) * 7919 + dim.cast("long") * 104_729 + F.pmod(node.cast("long") * 31 + dim * 17, F.lit(997)) * 613, F.lit(32)) - 16) / F.lit(16.0)


def dyadic_sql(node: str, dim: str) -> str:
    return f"(((({node}) % 1000003) * 7919 + ({dim}) * 104729 + ((({node}) * 31 + ({dim}) * 17) % 997) * 613) % 32 - 16) / 16.0"
