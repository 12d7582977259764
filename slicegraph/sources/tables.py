"""Reading and writing tables: Parquet with pruning, other formats, edge lists, partitioned and bucketed sinks."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def table(spark: SparkSession, sf_dir: str, name: str, cols: Sequence[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """A table of ``sf_dir``; columns and predicate reach the Parquet scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    df = df.where(where) if where is not None else df
    return df.select(*cols) if cols else df


def read(spark: SparkSession, fmt: str, path: str, schema: T.StructType | None = None, merge: bool = False, **options: str) -> DataFrame:
    reader = spark.read.format(fmt).options(**options)
    if merge:
        reader = reader.option("mergeSchema", "true")
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write(df: DataFrame, fmt: str, path: str, mode: str = "overwrite", by: Sequence[str] = (), **options: str) -> None:
    """Write in any format; ``by`` partitions the folder so that a later filter prunes it."""
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*by) if by else writer).save(path)


def edge_list(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    """Edges from text lines ``src<sep>dst[<sep>weight]``; lines that hold no two integers are left out."""
    part = F.split("value", sep)
    rows = spark.read.text(path).select(F.try_element_at(part, F.lit(1)).try_cast("long").alias("src"), F.try_element_at(part, F.lit(2)).try_cast("long").alias("dst"), F.coalesce(F.try_element_at(part, F.lit(3)).try_cast("double"), F.lit(1.0)).alias("w"))
    return rows.where("src is not null and dst is not null")


def save_bucketed(df: DataFrame, name: str, buckets: int, cols: Sequence[str]) -> None:
    """A managed table bucketed and sorted by ``cols``: joins on them need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *cols).sortBy(*cols).format("parquet").saveAsTable(name)


class SkewedEdges(DataSource):
    """``spark.read.format("skewed_edges")``: edges with power-law targets; options nodes, edges, power, parts, seed."""

    @classmethod
    def name(cls) -> str:
        return "skewed_edges"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema: T.StructType) -> SkewedReader:
        return SkewedReader({k: float(v) for k, v in self.options.items()})


class SkewedReader(DataSourceReader):
    def __init__(self, options: dict[str, float]):
        self.options = options

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(int(self.options.get("parts", 4)))]

    def read(self, partition: InputPartition):
        import numpy as np
        import pyarrow as pa

        parts, nodes = int(self.options.get("parts", 4)), int(self.options.get("nodes", 1000))
        total, power = int(self.options.get("edges", 10_000)), self.options.get("power", 2.0)
        own = total // parts + (partition.value < total % parts)
        rng = np.random.default_rng([int(self.options.get("seed", 42)), partition.value])
        for start in range(0, own, 65_536):
            n = min(65_536, own - start)
            src, dst = rng.integers(0, nodes, n), (nodes * rng.random(n) ** power).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst)], ["src", "dst"])
