"""Independent layouts: structure by the in-node's hash, features cut along the feature dimension."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicegraph.functions.hashing import owner
from slicegraph.plans.shared import materialise, shared_path


def assign_owner(df: DataFrame, id_col: str, n: int, hash: str = "mult") -> DataFrame:  # noqa: A002
    return df.withColumn("owner", owner(F.col(id_col), n, hash))


def place_edges_1d(edges: DataFrame, n: int) -> DataFrame:
    """An edge lives with the owner of its in-node."""
    return edges.withColumn("owner", owner(F.col("dst"), n))


def widths(f: int, n: int) -> list[tuple[int, int]]:
    """(first dim, number of dims) of each slice; the first f mod n slices hold one more."""
    size = [f // n + (s < f % n) for s in range(n)]
    return [(sum(size[:s]), size[s]) for s in range(n)]


def slice_features(feats: DataFrame, n: int, f: int) -> DataFrame:
    """(node, slice, lo, x): every node is in every slice with its share of the ``f`` dims; a projection, no shuffle."""
    cut = F.array(*[F.struct(F.lit(s).alias("slice"), F.lit(lo).alias("lo"), F.slice("x", lo + 1, w).alias("x")) for s, (lo, w) in enumerate(widths(f, n))])
    return feats.select("node", F.inline(cut))


def store_slices(feats: DataFrame, n: int, f: int) -> DataFrame:
    """:func:`slice_features` written once, a folder per slice: a filter on ``slice`` reads that slice's bytes alone."""
    return materialise(slice_features(feats, n, f), "slices", "slice")


def save_slices(sliced: DataFrame, name: str, buckets: int = 8, path: str | None = None) -> DataFrame:
    """The feature store as a table: a folder per slice, bucketed and sorted by node.

    A slice reads its own bytes alone, and a join on the node moves the other side to the buckets: features stay where they are
    even if a block is too large to ship.  Rows are dealt once, so that a bucket of a slice is one file.
    """
    spark = sliced.sparkSession
    writer = sliced.repartition(buckets, "node").write.mode("overwrite").partitionBy("slice").bucketBy(buckets, "node").sortBy("node").format("parquet")
    (writer.option("path", path) if path else writer).saveAsTable(name)
    return spark.table(name)


def bucketed_slices(feats: DataFrame, n: int, f: int) -> DataFrame:
    """:func:`slice_features` as a new table of :func:`save_slices` in the shared folder, with as many buckets as a shuffle has partitions."""
    spark = feats.sparkSession
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return save_slices(slice_features(feats, n, f), f"slices_{uuid.uuid4().hex[:12]}", buckets, shared_path(spark, "slices"))


def replicate_structure(edges: DataFrame, most_rows: int = 5_000_000) -> DataFrame:
    """Edges with a broadcast hint if they are few enough to stand on every machine, else unchanged."""
    return F.broadcast(edges) if edges.limit(most_rows + 1).count() <= most_rows else edges


def adjacency(edges: DataFrame) -> DataFrame:
    """(dst, nbrs), in-neighbours in ascending order."""
    return edges.groupBy("dst").agg(F.array_sort(F.collect_list("src")).alias("nbrs"))


def lay_out(edges: DataFrame, feats: DataFrame, structure: Callable[[DataFrame], DataFrame], features: Callable[[DataFrame], DataFrame]) -> tuple[DataFrame, DataFrame]:
    """Apply one placement to the structure and another to the features, each on its own."""
    return structure(edges), features(feats)


def work_balance(df: DataFrame, owner_col: str = "owner") -> DataFrame:
    """Rows per owner and their ratio to the mean."""
    per = df.groupBy(owner_col).agg(F.count("*").alias("n_rows"))
    mean = per.agg(F.avg("n_rows").alias("mean_rows"))
    return per.crossJoin(F.broadcast(mean)).select(F.col(owner_col).alias("owner"), "n_rows", (F.col("n_rows") / F.col("mean_rows")).alias("load"))
