"""Relational operators that Spark lacks a form for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, key: Column, lo: Column, hi: Column, width: float) -> DataFrame:
    """Rows of ``left`` whose ``key`` lies in [lo, hi] of ``right``: bins of ``width`` make it an equi-join."""
    a = left.withColumn("_bin", F.floor(key / width).cast("long"))
    b = right.withColumn("_bin", F.explode(F.sequence(F.floor(lo / width).cast("long"), F.floor(hi / width).cast("long"))))
    return a.join(b, "_bin").where((key >= lo) & (key <= hi)).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, ts: str, by: list[str], values: list[str]) -> DataFrame:
    """The latest row of ``right`` at or before each row of ``left``, per ``by``: one union and one window, no pairs."""
    marked = left.withColumn("_side", F.lit(1))
    other = right.select(*by, ts, F.struct(*values).alias("_found")).withColumn("_side", F.lit(0))
    window = Window.partitionBy(*by).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = marked.unionByName(other, allowMissingColumns=True)
    filled = both.withColumn("_last", F.last("_found", ignorenulls=True).over(window)).where("_side = 1")
    return filled.select(*left.columns, *[F.col(f"_last.{v}").alias(v) for v in values])


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int) -> DataFrame:
    """Equi-join that deals each key of ``big`` to ``salts`` tasks; ``small`` is repeated that often."""
    a = big.withColumn("_salt", F.pmod(F.xxhash64(*[c for c in big.columns]), F.lit(salts)))
    b = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)).cast("array<bigint>")))
    return a.join(b, [key, "_salt"]).drop("_salt")


def top_per_group(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("_r", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def vector_sum(df: DataFrame, by: list[str], vector: str, dims: int) -> DataFrame:
    """Element-wise sum of arrays per group, by generated columns."""
    sums = df.groupBy(*by).agg(*[F.sum(F.get(vector, F.lit(j))).alias(f"_s{j}") for j in range(dims)])
    return sums.select(*by, F.array(*[f"_s{j}" for j in range(dims)]).alias(vector))
