"""Execution strategies of linear-fold models: hybrid, feature pull, all-layer model parallelism, full graph.

All take blocks (list index 0 is block 1, farthest from the seeds), the seeds, features and layers, and return
activations (batch, node, x) of the seeds.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicegraph.operators import layout, models
from slicegraph.operators.models import Layer
from slicegraph.operators.sampling import _full_hop, _grow
from slicegraph.plans.shared import discard, materialise

#: Rows of a block that may be shipped to every slice; larger ones are joined by a shuffle on the source, which leaves features in place if the slices are bucketed (:func:`layout.save_slices`).
SHIP_ROWS = 2_000_000


def ship(df: DataFrame, most: int = SHIP_ROWS) -> DataFrame:
    """``df`` with a broadcast hint if it is counted to be small enough."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def frontiers(blocks: list[DataFrame], start: DataFrame) -> list[DataFrame]:
    """Nodes (batch, node) whose output layer l gives, for l = 1..k."""
    out = [start.select("batch", "node")]
    for block in reversed(blocks[1:]):
        out.append(_grow(out[-1], block))
    return out[::-1]


#: Products in one generated projection: "auto" leaves more to Arrow, as compiling them takes longer than they save; beyond the
#: second number the code would pass the JVM's 64 KB and be interpreted, so even "expr" does.
AUTO_TERMS, MOST_TERMS = 128, 512


def partials(rows: DataFrame, layer: Layer, lo: int, width: int, backend: str = "auto") -> DataFrame:
    """Partial sums of ``rows(batch, dst, a, b, x)`` by generated columns ("expr") or by NumPy on Arrow batches ("arrow"); "auto" goes by the number of terms."""
    terms = width * layer.width * (1 if layer.own is None else 2)
    if backend == "arrow" or terms > (AUTO_TERMS if backend == "auto" else MOST_TERMS):
        return _arrow(rows.select("batch", "dst", "a", "b", "x"), layer, lo, width)
    return weighted(rows, layer, lo, width)


def weighted(rows: DataFrame, layer: Layer, lo: int, width: int) -> DataFrame:
    """One row of partial sums z0.. for each term: the source's dims ``lo`` onwards times their rows of the weights."""
    x = [F.get("x", F.lit(j)) for j in range(width)]
    nbr = models.product(x, layer.nbr[lo : lo + width])
    own = models.product(x, layer.own[lo : lo + width]) if layer.own is not None else None
    z = [F.col("b") * q if own is None else F.col("a") * own[h] + F.col("b") * q for h, q in enumerate(nbr)]
    return rows.select("batch", "dst", *[c.alias(f"z{h}") for h, c in enumerate(z)])


def merge(partials: DataFrame, width: int, op: str = "sum") -> DataFrame:
    """Join the partial outputs of all slices: the one exchange of layer 1, ``width`` numbers a row."""
    return partials.groupBy("batch", "dst").agg(*[getattr(F, op)(f"z{h}").alias(f"z{h}") for h in range(width)])


def slice_partials(shipped: DataFrame, sliced: DataFrame, layer: Layer, n: int, backend: str = "auto") -> DataFrame:
    """Partial sums of every slice, computed where the slice is scanned: no exchange of features.

    ``sliced`` is filtered by slice, so that a stored table reads one folder for each branch.  ``backend`` as in :func:`partials`.
    """
    branches = []
    for s, (lo, width) in enumerate(layout.widths(layer.nbr.shape[0], n)):
        rows = sliced.where(F.col("slice") == s).select("node", "x").join(shipped, F.col("node") == F.col("src"))
        branches.append(partials(rows, layer, lo, width, backend))
    return reduce(DataFrame.union, branches)


def _arrow(rows: DataFrame, layer: Layer, lo: int, width: int) -> DataFrame:
    nbr, own, n_out = layer.nbr[lo : lo + width], None if layer.own is None else layer.own[lo : lo + width], layer.width

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column(4).flatten().to_numpy(zero_copy_only=False).reshape(-1, width)
            z = batch.column(3).to_numpy()[:, None] * (x @ nbr)
            if own is not None:
                z = z + batch.column(2).to_numpy()[:, None] * (x @ own)
            # Rows of one destination in a batch are added up before they leave the task.
            key, at = np.unique(np.stack([batch.column(0).to_numpy(), batch.column(1).to_numpy()], axis=1), axis=0, return_inverse=True)
            total = np.zeros((len(key), n_out))
            np.add.at(total, at.reshape(-1), z)
            yield pa.RecordBatch.from_arrays([pa.array(key[:, 0]), pa.array(key[:, 1]), *[pa.array(total[:, h]) for h in range(n_out)]], ["batch", "dst", *[f"z{h}" for h in range(n_out)]])

    return rows.mapInArrow(run, "batch long, dst long, " + ", ".join(f"z{h} double" for h in range(n_out)))


def _max_slices(shipped: DataFrame, sliced: DataFrame, layer: Layer, n: int) -> DataFrame:
    """Element-wise max stays inside a slice but must be complete before the product: one more exchange there."""
    branches = []
    for s, (lo, width) in enumerate(layout.widths(layer.nbr.shape[0], n)):
        rows = sliced.where(F.col("slice") == s).select("node", "x").join(shipped, F.col("node") == F.col("src"))
        x = [F.get("x", F.lit(j)) for j in range(width)]
        fold = rows.groupBy("batch", "dst").agg(*[F.max(F.when(F.col("a") == 1, c)).alias(f"o{j}") for j, c in enumerate(x)], *[F.max(F.when(F.col("a") == 0, c)).alias(f"m{j}") for j, c in enumerate(x)])
        own = models.product([F.col(f"o{j}") for j in range(width)], layer.own[lo : lo + width])
        nbr = models.product([F.coalesce(f"m{j}", F.lit(0.0)) for j in range(width)], layer.nbr[lo : lo + width])
        branches.append(fold.select("batch", "dst", *[(p + q).alias(f"z{h}") for h, (p, q) in enumerate(zip(own, nbr, strict=True))]))
    return reduce(DataFrame.union, branches)


def upper(h: DataFrame, rows: DataFrame, layer: Layer) -> DataFrame:
    """A layer on the owners: activations (batch, node, x) joined with its terms; nothing is sliced, merging is local."""
    width = layer.nbr.shape[0]
    joined = rows.join(h.select("batch", F.col("node").alias("src"), "x"), ["batch", "src"])
    if layer.kind == "max":
        one = joined.select("batch", "dst", F.col("dst").alias("src"), "a", "b", "x")
        x = [F.get("x", F.lit(j)) for j in range(width)]
        fold = one.groupBy("batch", "dst").agg(*[F.max(F.when(F.col("a") == 1, c)).alias(f"o{j}") for j, c in enumerate(x)], *[F.max(F.when(F.col("a") == 0, c)).alias(f"m{j}") for j, c in enumerate(x)])
        own = models.product([F.col(f"o{j}") for j in range(width)], layer.own)
        nbr = models.product([F.coalesce(f"m{j}", F.lit(0.0)) for j in range(width)], layer.nbr)
        return models.finish(fold.select("batch", "dst", *[(p + q).alias(f"z{i}") for i, (p, q) in enumerate(zip(own, nbr, strict=True))]), layer)
    return models.finish(merge(partials(joined, layer, 0, width), layer.width), layer)


def all_terms(blocks: list[DataFrame], start: DataFrame, layers: list[Layer], degrees: DataFrame | None = None) -> list[DataFrame]:
    return [models.terms(b, nodes, layer.kind, degrees) for b, nodes, layer in zip(blocks, frontiers(blocks, start), layers, strict=True)]


def hybrid(blocks: list[DataFrame], start: DataFrame, sliced: DataFrame, layers: list[Layer], n: int, degrees: DataFrame | None = None, backend: str = "auto", most: int = SHIP_ROWS) -> DataFrame:
    """First layer slice by slice where the features lie, one merge, later layers on the owners."""
    rows = all_terms(blocks, start, layers, degrees)
    shipped = ship(rows[0], most)
    first = _max_slices(shipped, sliced, layers[0], n) if layers[0].kind == "max" else slice_partials(shipped, sliced, layers[0], n, backend)
    h = models.finish(merge(first, layers[0].width), layers[0])
    for r, layer in zip(rows[1:], layers[1:], strict=True):
        h = upper(h, r, layer)
    return h.select("batch", "node", "x")


def fetch(blocks: list[DataFrame], start: DataFrame, feats: DataFrame) -> DataFrame:
    """The baseline's pull: whole feature vectors of all layer-0 nodes, sent to their batch's owner, whose rows are dealt by node too so that one batch is many tasks."""
    nodes = start.select("batch", "node")
    for block in reversed(blocks):
        nodes = _grow(nodes, block)
    return feats.join(nodes, "node").select("batch", "node", "x").repartition("batch", "node")


def feature_pull(blocks: list[DataFrame], start: DataFrame, feats: DataFrame, layers: list[Layer], degrees: DataFrame | None = None, fetched: DataFrame | None = None) -> DataFrame:
    """Baseline: every layer on the sample's owner, on fetched features; ``fetched(batch, node, x)`` if they are there already."""
    h = fetch(blocks, start, feats) if fetched is None else fetched
    for r, layer in zip(all_terms(blocks, start, layers, degrees), layers, strict=True):
        h = upper(h, r, layer)
    return h.select("batch", "node", "x")


def model_parallel(blocks: list[DataFrame], start: DataFrame, sliced: DataFrame, layers: list[Layer], n: int, degrees: DataFrame | None = None) -> DataFrame:
    """Slices in every layer: activations are cut again before each, and merged after it."""
    rows = all_terms(blocks, start, layers, degrees)
    h = None
    for r, layer in zip(rows, layers, strict=True):
        if h is None:
            h = models.finish(merge(slice_partials(ship(r), sliced, layer, n), layer.width), layer)
            continue
        branches = []
        for lo, width in layout.widths(layer.nbr.shape[0], n):
            cut = h.select("batch", F.col("node").alias("src"), F.slice("x", lo + 1, width).alias("x"))
            branches.append(weighted(r.join(cut, ["batch", "src"]), layer, lo, width))
        h = models.finish(merge(reduce(DataFrame.union, branches), layer.width), layer)
    return h.select("batch", "node", "x")


def full_blocks(edges: DataFrame, feats: DataFrame, k: int) -> tuple[list[DataFrame], DataFrame]:
    """Every node as a seed, every edge in every block."""
    start = feats.select(F.lit(0).cast("long").alias("batch"), "node")
    block = edges.select(F.lit(0).cast("long").alias("batch"), "dst", "src")
    return [block] * k, start


def full_graph(edges: DataFrame, feats: DataFrame, layers: list[Layer], n: int, f: int, strategy: str = "hybrid", most: int = SHIP_ROWS) -> DataFrame:
    """All nodes at once: "hybrid" slices layer 1; "pull" joins whole features, as the full-batch baseline does."""
    blocks, start = full_blocks(edges, feats, len(layers))
    if strategy == "pull":
        return feature_pull(blocks, start, feats, layers)
    if edges.limit(most + 1).count() <= most:
        return hybrid(blocks, start, layout.slice_features(feats, n, f), layers, n, most=most)
    if any(layer.kind == "max" for layer in layers):
        # The fold comes before the product, so the block is moved to the buckets of the slices, which stay in place.
        return hybrid(blocks, start, layout.bucketed_slices(feats, n, f), layers, n, most=most)
    return _whole(edges, feats, layers, n, f)


def _whole(edges: DataFrame, feats: DataFrame, layers: list[Layer], n: int, f: int) -> DataFrame:
    """Linear-fold layers of all nodes on more edges than can be shipped: the product comes before the fold.

    Every slice multiplies its dims once a node, the products are merged by node, ``width`` numbers a row, and the edges are joined once a
    layer, with neither features nor terms on them: what a term weighs is a factor of its source and one of its destination.
    """
    degrees = materialise(edges.groupBy("dst").agg(F.count("*").alias("deg")), "degrees")
    h = None
    for layer in layers:
        names = [f"{side}{j}" for side in ("q", "s")[: 1 if layer.own is None else 2] for j in range(layer.width)]

        def products(rows: DataFrame, lo: int, width: int, layer: Layer = layer, names: list[str] = names) -> DataFrame:
            x = [F.get("x", F.lit(j)) for j in range(width)]
            cols = [c for w in (layer.nbr, layer.own) if w is not None for c in models.product(x, w[lo : lo + width])]
            return rows.select("node", *[c.alias(name) for c, name in zip(cols, names, strict=True)])

        if h is None:
            sliced = layout.slice_features(feats, n, f)
            cuts = [products(sliced.where(F.col("slice") == s), lo, width) for s, (lo, width) in enumerate(layout.widths(f, n))]
            z = reduce(DataFrame.union, cuts).groupBy("node").agg(*[F.sum(c).alias(c) for c in names])
        else:
            z = products(h, 0, layer.nbr.shape[0])
        gcn = layer.kind == "gcn"
        if gcn:
            root = F.sqrt(F.coalesce("deg", F.lit(0)) + 1.0)
            z = z.join(degrees.withColumnRenamed("dst", "node"), "node", "left").select("node", *[(F.col(c) / root).alias(c) for c in names])
        z = materialise(z, "products")
        q = [f"q{j}" for j in range(layer.width)]
        sums = edges.join(z.select(F.col("node").alias("src"), *q), "src").groupBy("dst").agg(*[F.sum(c).alias(f"t{c}") for c in q])
        # A mean has its neighbours even where the node itself has no features.
        rows = z.join(sums, F.col("node") == F.col("dst"), "left" if gcn else "full").select(F.coalesce("node", "dst").alias("dst"), *names, *[F.coalesce(f"t{c}", F.lit(0.0)).alias(f"t{c}") for c in q])
        rows = rows.join(degrees, "dst", "left")
        deg = F.coalesce("deg", F.lit(0))
        own = lambda j: F.coalesce(f"s{j}", F.lit(0.0)) if f"s{j}" in names else F.lit(0.0)  # noqa: B023, E731
        out = [(F.col(f"tq{j}") + F.col(f"q{j}")) / F.sqrt(deg + 1.0) if gcn else own(j) + F.col(f"tq{j}") / F.greatest(deg, F.lit(1)) for j in range(layer.width)]
        h = materialise(models.finish(rows.select(F.lit(0).cast("long").alias("batch"), "dst", *[c.alias(f"z{j}") for j, c in enumerate(out)]), layer), "layer")
    return h.select("batch", "node", "x")


def collapsed(edges: DataFrame, feats: DataFrame, start: DataFrame, weights: np.ndarray, n: int, k: int) -> DataFrame:
    """SGCN in one step: k propagations inside every slice, then one product and a merge of classes at the seeds only.

    A propagation makes the rows that the next one reads, so the last one makes the seeds' alone.  Degrees are those of the whole graph.
    """
    nodes = feats.select(F.col("node").alias("dst"))
    degrees = edges.select("dst").union(nodes).groupBy("dst").agg((F.count("*") - 1).alias("indeg"))
    degrees = materialise(degrees.select(F.col("dst").alias("node"), "indeg"), "degrees")
    frontier, rows = start.select("batch", "node"), []
    for _ in range(k):
        block = materialise(_full_hop(edges, ship(frontier)), "block")
        rows.append(materialise(models.terms(block, frontier, "gcn", degrees).select("batch", "dst", "src", "b"), "terms"))
        frontier = materialise(_grow(frontier, block), "frontier")
        discard(block)
    branches = []
    f = weights.shape[0]
    for s, (lo, width) in enumerate(layout.widths(f, n)):
        x = layout.slice_features(feats, n, f).where(F.col("slice") == s).select("node", *[F.get("x", F.lit(j)).alias(f"x{j}") for j in range(width)])
        x = x.join(frontier, "node")
        for terms in reversed(rows):
            sent = x.withColumnRenamed("node", "src")
            x = terms.join(sent, ["batch", "src"]).groupBy("batch", "dst").agg(*[F.sum(F.col("b") * F.col(f"x{j}")).alias(f"x{j}") for j in range(width)]).withColumnRenamed("dst", "node")
        out = models.product([F.col(f"x{j}") for j in range(width)], weights[lo : lo + width])
        branches.append(x.select("batch", F.col("node").alias("dst"), *[c.alias(f"z{h}") for h, c in enumerate(out)]))
    merged = merge(reduce(DataFrame.union, branches), weights.shape[1])
    return merged.select("batch", F.col("dst").alias("node"), F.array(*[f"z{h}" for h in range(weights.shape[1])]).alias("x"))
