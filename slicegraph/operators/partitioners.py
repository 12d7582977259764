"""Partitioner baselines: node owners (node, part) or vertex-cuts (src, dst, part)."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slicegraph.functions.hashing import owner
from slicegraph.plans.shared import discard, materialise


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct()


def node_hash(edges: DataFrame, n: int) -> DataFrame:
    """Random placement, features with the node."""
    return nodes_of(edges).select("node", owner(F.col("node"), n).alias("part"))


def random_vertex_cut(edges: DataFrame, n: int) -> DataFrame:
    """Each edge to the hash of its two ends; nodes are replicated where their edges are."""
    mixed = F.pmod(F.col("src"), F.lit(1_000_003)) * 31 + F.pmod(F.col("dst"), F.lit(1_000_003)) * 17
    return edges.select("src", "dst", owner(mixed, n).alias("part"))


def grid_cut(edges: DataFrame, rows: int, cols: int) -> DataFrame:
    """Machine (row by source, column by target): a node has at most rows + cols - 1 replicas."""
    return edges.select("src", "dst", (owner(F.col("src"), rows) * cols + owner(F.col("dst") + 7, cols)).alias("part"))


def three_d(edges: DataFrame, n: int, feature_layers: int) -> DataFrame:
    """(src, dst, layer, part): every feature layer has n / layers machines and cuts the edges among them."""
    per = n // feature_layers
    mixed = F.pmod(F.col("src"), F.lit(1_000_003)) * 31 + F.pmod(F.col("dst"), F.lit(1_000_003)) * 17
    layers = F.explode(F.sequence(F.lit(0), F.lit(feature_layers - 1)))
    return edges.select("src", "dst", layers.alias("layer")).select("src", "dst", "layer", (F.col("layer") * per + owner(mixed, per)).alias("part"))


def feature_replicas(parts: DataFrame) -> DataFrame:
    """(node, part): the features a machine must hold under a vertex-cut."""
    return parts.select(F.col("src").alias("node"), "part").union(parts.select("dst", "part")).distinct()


def label_propagation(edges: DataFrame, n: int, iters: int = 5, imbalance: float = 1.05) -> DataFrame:
    """Balanced label propagation: nodes move to the part most of their neighbours are in while it has room."""
    both = materialise(edges.select("src", "dst").union(edges.select("dst", "src")).distinct(), "sym")
    parts = materialise(nodes_of(edges).select("node", owner(F.col("node"), n).alias("part")), "parts")
    total = parts.count()
    for i in range(iters):
        parts = _refined(both.withColumn("w", F.lit(1)), parts.withColumn("size", F.lit(1)), n, imbalance * total / n, i).select("node", "part")
        parts = materialise(parts, "parts")
    discard(both)
    return parts


def _refined(both: DataFrame, parts: DataFrame, n: int, capacity: float, turn: int) -> DataFrame:
    """One pass: best positive gains first into each part while its room lasts; a hashed half of the candidates moves at a time."""
    to = both.join(parts.select(F.col("node").alias("dst"), F.col("part").alias("q")), "dst").groupBy("src", "q").agg(F.sum("w").alias("w"))
    best = to.groupBy("src").agg(F.max(F.struct("w", (-F.col("q")).alias("q"))).alias("m"))
    own = parts.join(to.select(F.col("src").alias("node"), F.col("q").alias("part"), F.col("w").alias("here")), ["node", "part"], "left")
    wish = own.join(best.select(F.col("src").alias("node"), (-F.col("m.q")).alias("to"), F.col("m.w").alias("there")), "node")
    gain = F.col("there") - F.coalesce("here", F.lit(0))
    wish = wish.where((F.col("to") != F.col("part")) & (gain > 0) & (F.pmod(F.xxhash64("node", F.lit(turn)), F.lit(2)) == 0)).select("node", "to", "size", gain.alias("gain"))
    loads = parts.groupBy(F.col("part").alias("to")).agg(F.sum("size").alias("load"))
    running = F.sum("size").over(Window.partitionBy("to").orderBy(F.desc("gain"), "node").rowsBetween(Window.unboundedPreceding, 0))
    moved = wish.withColumn("running", running).join(F.broadcast(loads), "to").where(F.col("running") + F.col("load") <= capacity).select("node", "to")
    return parts.join(moved, "node", "left").select("node", F.coalesce("to", "part").alias("part"), "size")


def min_edge_cut(edges: DataFrame, n: int, imbalance: float = 1.05, passes: int = 3, coarse: int = 2_000, most_edges: int = 5_000_000) -> DataFrame:
    """Multilevel: heavy edges are contracted in small clusters, the coarsest graph is grown greedily, then refined on the way back.

    Any graph coarsens: what has no heavy neighbour left to join is clustered with others of the same best neighbour, and at last by a hash.
    The coarsest graph alone reaches the driver: at most ``coarse`` nodes and ``most_edges`` edges, or some tens of nodes a part where the
    sizes of clusters end the coarsening.  Every level is a written table that holds an edge once.
    """
    ends = edges.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).where("src != dst")
    graph = materialise(ends.distinct().withColumn("w", F.lit(1).cast("long")), "level")
    sizes = materialise(nodes_of(edges).withColumn("size", F.lit(1).cast("long")), "sizes")
    graphs, all_sizes, maps = [graph], [sizes], []
    total = count = sizes.count()
    while count > coarse or graph.count() > most_edges:
        # A cluster holds up to two rooms, and at most an eighth of a part.
        room = min(max(1.0, total / n / 16), 8.0 * total / count)
        for by_hash in (False, True):
            lift = materialise(_clusters(_both(graph), sizes, room, len(maps), count, by_hash), "lift")
            fewer = lift.select("into").distinct().count()
            if fewer <= 0.95 * count:
                break
        if fewer > 0.95 * count:
            break
        count = fewer
        sizes = materialise(sizes.join(lift, "node").groupBy(F.col("into").alias("node")).agg(F.sum("size").alias("size")), "sizes")
        up = graph.join(lift.select(F.col("node").alias("src"), F.col("into").alias("s")), "src").join(lift.select(F.col("node").alias("dst"), F.col("into").alias("d")), "dst").where("s != d")
        graph = materialise(up.groupBy(F.least("s", "d").alias("src"), F.greatest("s", "d").alias("dst")).agg(F.sum("w").alias("w")), "level")
        graphs.append(graph)
        all_sizes.append(sizes)
        maps.append(lift)
    parts = _grown(_both(graphs[-1]).collect(), {r.node: r.size for r in all_sizes[-1].collect()}, n, imbalance * total / n)
    parts = edges.sparkSession.createDataFrame(list(parts.items()), "node long, part int")
    for level in reversed(range(len(graphs))):
        parts = parts.join(all_sizes[level], "node")
        for turn in range(passes):
            parts = materialise(_refined(_both(graphs[level]), parts, n, imbalance * total / n, turn), "parts")
        if level:
            parts = maps[level - 1].join(parts.select(F.col("node").alias("into"), "part"), "into").select("node", "part")
    out = materialise(parts.select("node", "part"), "cut")
    discard(*graphs, *all_sizes, *maps)
    return out


def _both(half: DataFrame) -> DataFrame:
    """Both directions of edges (src, dst, w) that are held once."""
    return half.select(F.inline(F.array(F.struct("src", "dst", "w"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))))


def _clusters(both: DataFrame, sizes: DataFrame, room: float, level: int, count: int, by_hash: bool = False) -> DataFrame:
    """(node, into): clusters of nodes up to ``room`` in size, each cut so that it holds two rooms at most; larger nodes stay alone.

    A hashed eighth of the nodes lead.  A node joins the leader it has most weight to; without one it joins its mutual best neighbour, else the
    others whose best neighbour is the same; without neighbours, or ``by_hash``, those of its hash.
    """
    small = sizes.where(F.col("size") <= room)
    leads = lambda v: F.pmod(F.xxhash64(v, F.lit(level)), F.lit(8)) == 0
    spread = F.pmod(F.xxhash64("node", F.lit(level), F.lit(1)), F.lit(max(1, count // 8)))
    if by_hash:
        chosen = small.select("node", "size", F.lit(3).alias("how"), spread.alias("key"), F.lit(0).cast("long").alias("w"))
    else:
        near = both.join(small.select(F.col("node").alias("src")), "src").join(small.select(F.col("node").alias("dst")), "dst")
        pair = F.struct("w", F.xxhash64(F.least("src", "dst"), F.greatest("src", "dst"), F.lit(level)).alias("tie"), "dst")
        picked = near.groupBy("src").agg(F.max(F.when(leads("dst"), pair)).alias("lead"), F.max(pair).alias("best"))
        best = materialise(small.join(picked, F.col("node") == F.col("src"), "left").select("node", "size", "lead", "best"), "best")
        back = best.select(F.col("node").alias("other"), F.col("best.dst").alias("its"))
        rows = best.join(back, F.col("best.dst") == F.col("other"), "left").withColumn("mutual", F.col("its") == F.col("node"))
        how = F.when(leads("node") | F.col("lead").isNotNull(), 0).when(F.col("mutual"), 1).when(F.col("best").isNotNull(), 2).otherwise(3)
        key = F.when(leads("node"), F.col("node")).when(F.col("lead").isNotNull(), F.col("lead.dst")).when(F.col("mutual"), F.least("node", "best.dst")).otherwise(F.coalesce("best.dst", spread))
        chosen = rows.select("node", "size", how.alias("how"), key.alias("key"), F.coalesce("lead.w", "best.w", F.lit(0)).alias("w"))
    first = Window.partitionBy("how", "key").orderBy((F.col("node") != F.col("key")).cast("int"), F.desc("w"), "node").rowsBetween(Window.unboundedPreceding, 0)
    cut = chosen.select("node", "how", "key", F.floor((F.sum("size").over(first) - F.col("size")) / room).alias("cut"))
    into = F.min("node").over(Window.partitionBy("how", "key", "cut"))
    return cut.select("node", into.alias("into")).union(sizes.where(F.col("size") > room).select("node", F.col("node").alias("into")))


def _grown(rows: list, sizes: dict[int, int], n: int, capacity: float) -> dict[int, int]:
    """Greedy growth on the driver: heavy nodes first, each to the part it has most weight to among those with room."""
    near: dict[int, list[tuple[int, int]]] = {v: [] for v in sizes}
    for r in rows:
        near[r.src].append((r.dst, r.w))
    part: dict[int, int] = {}
    load = np.zeros(n)
    order, seen = [], set()
    for start in sorted(sizes, key=lambda v: (-sum(w for _, w in near[v]), v)):
        stack = [start]
        while stack:
            v = stack.pop()
            if v in seen:
                continue
            seen.add(v)
            order.append(v)
            stack += [u for u, _ in sorted(near[v], key=lambda x: x[1]) if u not in seen]
    for v in order:
        pull = np.zeros(n)
        for u, w in near[v]:
            if u in part:
                pull[part[u]] += w
        room = load + sizes[v] <= capacity
        score = np.where(room, pull * (1 - load / capacity) - 1e-9 * load, -np.inf)
        best = int(score.argmax()) if room.any() else int(load.argmin())
        part[v] = best
        load[best] += sizes[v]
    return part


def online_rebalance(owners: DataFrame, cost: DataFrame, n: int, imbalance: float = 1.05) -> DataFrame:
    """One online step from per-node costs: overloaded parts give their costliest nodes to the part with most room.

    Only the ``n`` loads reach the driver.
    """
    rows = owners.join(cost, "node")
    loads = {p: 0.0 for p in range(n)} | {r.part: r.load for r in rows.groupBy("part").agg(F.sum("cost").alias("load")).collect()}
    mean = sum(loads.values()) / n
    moves = []
    for p in sorted(loads, key=lambda q: -loads[q]):
        excess = loads[p] - imbalance * mean
        target = min(loads, key=loads.__getitem__)
        if excess > 0 and target != p:
            moves.append((p, target, min(excess, mean - loads[target])))
            loads[p], loads[target] = loads[p] - moves[-1][2], loads[target] + moves[-1][2]
    if not moves:
        return owners
    plan = owners.sparkSession.createDataFrame(moves, "part int, to int, amount double")
    running = F.sum("cost").over(Window.partitionBy("part").orderBy(F.desc("cost"), "node").rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("running", running).join(F.broadcast(plan), "part", "left").select("node", F.when(F.col("running") <= F.col("amount"), F.col("to")).otherwise(F.col("part")).alias("part"))


# -- quality ---------------------------------------------------------------------


def edge_cut(edges: DataFrame, owners: DataFrame) -> DataFrame:
    """Share of edges whose ends have different owners."""
    a, b = owners.select(F.col("node").alias("src"), F.col("part").alias("p")), owners.select(F.col("node").alias("dst"), F.col("part").alias("q"))
    return edges.join(a, "src").join(b, "dst").agg(F.count("*").alias("n_edges"), F.sum((F.col("p") != F.col("q")).cast("long")).alias("n_cut"))


def replication(parts: DataFrame) -> DataFrame:
    """Copies of a node over machines, averaged over nodes."""
    return feature_replicas(parts).agg(F.count("*").alias("n_replicas"), F.countDistinct("node").alias("n_nodes"))


def memory(parts: DataFrame, f: int) -> DataFrame:
    """(part, bytes): edges of 16 bytes and float features of every replica."""
    e = parts.groupBy("part").agg((F.count("*") * 16).alias("structure_bytes"))
    x = feature_replicas(parts).groupBy("part").agg((F.count("*") * f * 4).alias("feature_bytes"))
    return e.join(x, "part", "full").select("part", F.coalesce("structure_bytes", F.lit(0)).alias("structure_bytes"), F.coalesce("feature_bytes", F.lit(0)).alias("feature_bytes"))


def remote_share(blocks: list[DataFrame], start: DataFrame, owners: DataFrame) -> DataFrame:
    """(hop, n_nodes, n_remote): nodes reached at a hop that are not with their seed; each seed is a batch of its own."""
    home = start.join(owners, "node").select("batch", F.col("part").alias("home"))
    hops = [b.select(F.lit(h).alias("hop"), "batch", F.col("src").alias("node")).distinct() for h, b in enumerate(reversed(blocks), 1)]
    rows = reduce(DataFrame.union, hops).join(owners, "node").join(home, "batch")
    return rows.groupBy("hop").agg(F.count("*").alias("n_nodes"), F.sum((F.col("part") != F.col("home")).cast("long")).alias("n_remote"))


def balance(parts: DataFrame) -> DataFrame:
    per = parts.groupBy("part").agg(F.count("*").alias("load"))
    return per.agg(F.max("load").alias("max_load"), F.sum("load").alias("total_load"), F.count("*").alias("n_parts"))


def timed(fn: Callable[[], DataFrame]) -> tuple[DataFrame, float]:
    """The written result of ``fn`` and its wall seconds."""
    begun = time.perf_counter()
    out = materialise(fn(), "timed")
    return out, time.perf_counter() - begun
