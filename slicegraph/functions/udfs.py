"""User-defined functions: Arrow and pandas scalars, grouped aggregates, table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def leaky_pandas(x: pd.Series) -> pd.Series:
    return x.where(x > 0, x * 0.5)


@F.arrow_udf(T.DoubleType())
def leaky_arrow(x: pa.Array) -> pa.Array:
    return pc.if_else(pc.greater(x, 0.0), x, pc.multiply(x, 0.5))


@F.udf(T.DoubleType(), useArrow=True)
def leaky_python(x):
    return None if x is None else x if x > 0 else x * 0.5


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def vector_mean(x: pd.Series) -> list[float]:
    return np.mean(np.stack(x.to_list()), axis=0).tolist() if len(x) else []


@F.udtf(returnType=T.StructType([T.StructField("step", T.IntegerType()), T.StructField("node", T.LongType())]))
class Walk:
    """A hash-driven walk of ``length`` steps over node numbers below ``n``."""

    def eval(self, node: int, length: int, n: int):
        for step in range(length):
            yield step, node
            node = (node * 31 + step * 17 + 7) % n


def partition_totals(df: DataFrame, column: str) -> DataFrame:
    """(n, total) per Arrow batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_pydict({"n": [b.num_rows], "total": [pc.sum(b.column(0)).as_py() or 0.0]})

    return df.select(F.col(column).cast("double").alias(column)).mapInArrow(run, "n long, total double")


def group_spread(df: DataFrame, key: str, column: str) -> DataFrame:
    def run(t: pa.Table) -> pa.Table:
        x = t.column(column)
        return pa.table({key: [t.column(key)[0].as_py()], "spread": [pc.max(x).as_py() - pc.min(x).as_py()]})

    return df.select(key, F.col(column).cast("double").alias(column)).groupBy(key).applyInArrow(run, f"{key} string, spread double")


def cogrouped(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """(key, rows on the left, rows on the right)."""

    def run(x: pa.Table, y: pa.Table) -> pa.Table:
        k = (x if x.num_rows else y).column(key)[0].as_py()
        return pa.table({key: pa.array([k], pa.int64()), "n_left": [x.num_rows], "n_right": [y.num_rows]})

    return a.groupBy(key).cogroup(b.groupBy(key)).applyInArrow(run, f"{key} long, n_left long, n_right long")


def register(spark: SparkSession) -> None:
    """SQL names: a Python function, and an inlined SQL function."""
    spark.udf.register("leaky_python", leaky_python)
    spark.udtf.register("walk", Walk)
    spark.sql("create or replace temporary function leaky_sql(x double) returns double return case when x > 0 then x else x * 0.5 end")
