"""Connected components by alternating large-star and small-star, on tables of links; few links are joined on the driver."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicegraph.plans.shared import discard, materialise

#: Links, of 16 bytes, that the driver may take; more are joined by stars.
FEW = 1 << 17


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v") % 1_000_003).alias("h")).first()
    return row.n, row.h


def _large_star(edges: DataFrame) -> DataFrame:
    """Every node links its larger neighbours to the least of its neighbourhood."""
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Every node links itself and its smaller neighbours to the least of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least.select("u", F.col("m").alias("v"))).where("u != v").distinct()


def _joined(links: pa.Table) -> pa.Table:
    """(id, component) of every end of ``links(u, v)``; component is the least id reachable."""
    up: dict[int, int] = {}

    def top(v: int) -> int:
        while (w := up.setdefault(v, v)) != v:
            up[v] = v = up[w]
        return v

    for u, v in zip(links["u"].to_pylist(), links["v"].to_pylist(), strict=True):
        a, b = top(u), top(v)
        up[max(a, b)] = min(a, b)
    return pa.table({"id": pa.array(up, pa.int64()), "component": pa.array([top(v) for v in up], pa.int64())})


def components(edges: DataFrame, most: int = 60, few: int = FEW) -> DataFrame:
    """(id, component) for every node of ``edges(u, v)``; component is the least id reachable.

    Up to ``few`` distinct links are joined on the driver, more by rounds of stars with the same result.  Null ends and self links are left out; repeated links count once; no links give no rows.
    Each round is one written table, so no round depends on an earlier one's executors.
    """
    edges = edges.where("u is not null and v is not null and u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    edges = materialise(edges, "links")
    links = edges.limit(few + 1).select(F.col("u").cast("long"), F.col("v").cast("long")).toArrow()
    if 0 < len(links) <= few:
        ends = edges.sparkSession.createDataFrame(_joined(links))
        discard(edges)
        return ends
    state = _state(edges)
    for _ in range(most):
        if not state[0]:
            break
        old, edges = edges, materialise(_small_star(_large_star(edges)), "stars")
        discard(old)
        before, state = state, _state(edges)
        if state == before:
            break
    else:
        raise RuntimeError("components have not settled")
    ends = edges.select(F.col("u").alias("id"), F.col("v").alias("component"))
    return ends.union(edges.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
