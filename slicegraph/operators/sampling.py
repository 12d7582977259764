"""Minibatches and computation graphs, from structure alone."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slicegraph.functions.hashing import priority


def minibatches(labels: DataFrame, b: int, epoch: int = 0, seed: int = 42, exact: bool = True, n_batches: int | None = None) -> DataFrame:
    """(batch, node).  Exact batches of ``b`` follow one random order over the labelled nodes, ranked in the 4096 cells of its leading digits
    at once and offset by the cells' counts; ``exact=False`` with ``n_batches`` hashes every node to its batch without any order."""
    if not exact:
        return labels.select(F.pmod(F.xxhash64("node", F.lit(seed + epoch)), F.lit(n_batches)).alias("batch"), "node")
    key = priority(seed + epoch, 0, F.col("node"))
    rows = labels.select("node", key.alias("key"), F.substring(key, 1, 3).alias("cell"))
    ahead = F.coalesce(F.sum("n").over(Window.orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    cells = rows.groupBy("cell").agg(F.count("*").alias("n")).select("cell", ahead.alias("ahead"))
    place = F.col("ahead") + F.row_number().over(Window.partitionBy("cell").orderBy("key", "node")) - 1
    return rows.join(F.broadcast(cells), "cell").select(F.floor(place / b).cast("long").alias("batch"), "node")


def seeds(nodes: DataFrame, b: int, seed: int = 42) -> DataFrame:
    """(batch 0, node): the ``b`` nodes first in the shared random order; a top-k, no full sort."""
    return nodes.select(F.lit(0).cast("long").alias("batch"), "node").orderBy(priority(seed, 0, F.col("node")), "node").limit(b)


def _full_hop(edges: DataFrame, frontier: DataFrame) -> DataFrame:
    return edges.join(frontier.select("batch", F.col("node").alias("dst")), "dst").select("batch", "dst", "src")


def _sampled_hop(edges: DataFrame, frontier: DataFrame, fanout: int, hop: int, seed: int, prefilter: float | None = None) -> DataFrame:
    """At most ``fanout`` in-neighbours per frontier node, the first in the shared random order.

    ``prefilter`` keeps only edges that a hash lets through with probability prefilter * fanout / degree before they are
    ranked, which bounds the sort at hubs; nodes that end up short are ranked in full.
    """
    reached = _full_hop(edges, frontier)
    rank = F.row_number().over(Window.partitionBy("batch", "dst").orderBy(priority(seed, hop, F.col("src"), F.col("dst")), "src"))
    if prefilter is None:
        return reached.withColumn("r", rank).where(F.col("r") <= fanout).drop("r")
    degrees = reached.groupBy("batch", "dst").agg(F.count("*").alias("deg"))
    # The md5 order's own leading digits are the draw, so the survivors are exactly the first ones.
    draw = F.conv(F.substring(priority(seed, hop, F.col("src"), F.col("dst")), 1, 8), 16, 10).cast("long") / F.lit(float(2**32))
    kept = reached.join(degrees, ["batch", "dst"]).where((F.col("deg") <= fanout) | (draw < prefilter * fanout / F.col("deg")))
    enough = kept.groupBy("batch", "dst").agg(F.count("*").alias("got"), F.max("deg").alias("deg")).where("got >= least(deg, %d)" % fanout).select("batch", "dst")
    few = reached.join(enough, ["batch", "dst"], "left_anti")
    chosen = kept.join(enough, ["batch", "dst"]).select("batch", "dst", "src").union(few)
    return chosen.withColumn("r", rank).where(F.col("r") <= fanout).drop("r")


def _grow(frontier: DataFrame, block: DataFrame) -> DataFrame:
    return frontier.select("batch", "node").union(block.select("batch", F.col("src").alias("node"))).distinct()


def full_blocks(edges: DataFrame, start: DataFrame, k: int) -> list[DataFrame]:
    """Blocks of the full ``k``-hop in-neighbourhood; block k is at the seeds, block 1 farthest out (list index 0)."""
    out, frontier = [], start
    for _ in range(k):
        out.append(_full_hop(edges, frontier))
        frontier = _grow(frontier, out[-1])
    return out[::-1]


def sampled_blocks(edges: DataFrame, start: DataFrame, fanouts: tuple[int, ...] = (25, 10), seed: int = 42, prefilter: float | None = None) -> list[DataFrame]:
    """Blocks of a sampled neighbourhood; ``fanouts`` begin at the seeds."""
    out, frontier = [], start
    for hop, f in enumerate(fanouts, 1):
        out.append(_sampled_hop(edges, frontier, f, hop, seed, prefilter))
        frontier = _grow(frontier, out[-1])
    return out[::-1]


def drawable(edges: DataFrame, fanouts: tuple[int, ...], seed: int = 42) -> DataFrame:
    """The edges that :func:`sampled_blocks` may draw at some hop: the order of a hop does not depend on the batch, so blocks drawn from these are the same."""
    out = None
    for hop, f in enumerate(fanouts, 1):
        rank = F.row_number().over(Window.partitionBy("dst").orderBy(priority(seed, hop, F.col("src"), F.col("dst")), "src"))
        first = edges.select("src", "dst", rank.alias("r")).where(F.col("r") <= f).drop("r")
        out = first if out is None else out.union(first)
    return out.distinct()


def sampled_with_replacement(edges: DataFrame, start: DataFrame, fanout: int, hop: int = 1, seed: int = 42) -> DataFrame:
    """``fanout`` draws per frontier node from its in-neighbours, repeats allowed: places are drawn from the degree and joined, so no hub's neighbours become one value."""
    near = _full_hop(edges, start)
    ranked = near.withColumn("at", F.row_number().over(Window.partitionBy("batch", "dst").orderBy("src")).cast("long"))
    degrees = near.groupBy("batch", "dst").agg(F.count("*").alias("deg"))
    drawn = degrees.select("batch", "dst", "deg", F.explode(F.sequence(F.lit(1), F.lit(fanout))).alias("t"))
    drawn = drawn.select("batch", "dst", (F.pmod(F.xxhash64("batch", "dst", "t", F.lit(seed + hop)), F.col("deg")) + 1).alias("at"))
    return drawn.join(ranked, ["batch", "dst", "at"]).select("batch", "dst", "src")


def layer_nodes(blocks: list[DataFrame], start: DataFrame) -> DataFrame:
    """(batch, layer, node) for layers 0 (farthest) to k (the seeds); a layer holds the one above it."""
    k, frontier = len(blocks), start.select("batch", "node")
    layers = [frontier.withColumn("layer", F.lit(k))]
    for depth, block in enumerate(reversed(blocks), 1):
        frontier = _grow(frontier, block)
        layers.append(frontier.withColumn("layer", F.lit(k - depth)))
    return reduce(DataFrame.unionByName, layers).select("batch", "layer", "node")


def sizes(blocks: list[DataFrame], start: DataFrame) -> DataFrame:
    """(batch, layer, n_nodes, n_edges); layer 0 has no edges."""
    nodes = layer_nodes(blocks, start).groupBy("batch", "layer").agg(F.count("*").alias("n_nodes"))
    edges = reduce(DataFrame.unionByName, [b.withColumn("layer", F.lit(i)) for i, b in enumerate(blocks, 1)]).groupBy("batch", "layer").agg(F.count("*").alias("n_edges"))
    return nodes.join(edges, ["batch", "layer"], "left").select("batch", "layer", "n_nodes", F.coalesce("n_edges", F.lit(0)).cast("long").alias("n_edges"))
