"""The step-wise layer program: lay out, emit, fold, project, merge, finish.

``layout.lay_out`` is the first step.  Each other step is a function on DataFrames whose vectors are generated columns, so
a layer written with it stays inside whole-stage code.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from slicegraph.operators import cost, execution, layout, models

FOLDS = {"sum": F.sum, "mean": F.avg, "max": F.max, "min": F.min}


@dataclass(frozen=True)
class Step:
    """A projection step: element-wise on the columns of a vector, or one linear map of both sides."""

    name: str
    mixes: bool
    run: Callable[[list[Column]], list[Column]] | None = None
    own: np.ndarray | None = None
    nbr: np.ndarray | None = None


def elementwise(name: str, fn: Callable[[list[Column]], list[Column]]) -> Step:
    return Step(name, False, fn)


def linear(own: np.ndarray, nbr: np.ndarray) -> Step:
    return Step("linear", True, None, own, nbr)


@dataclass
class Layer:
    """Message, fold, projection steps (at most one that mixes positions), merge operator and finish of a layer.

    ``message(source columns, destination columns or None, edge columns)`` gives what an edge sends, by default the source's vector; it must
    work on each position alone, as layer 1 sees one slice at a time.  ``reads_dst`` joins the destination's vector for it.
    """

    fold: str
    project: list[Step] = field(default_factory=list)
    merge: str = "sum"
    finish: str = "relu"
    message: Callable[[list[Column], list[Column] | None, dict[str, Column]], list[Column]] | None = None
    reads_dst: bool = False

    def __post_init__(self) -> None:
        if self.fold not in FOLDS:
            raise ValueError(f"fold {self.fold}")
        if sum(s.mixes for s in self.project) != 1:
            raise ValueError("a projection has exactly one step that is not element-wise, whose output is partial")

    @property
    def mixing(self) -> Step:
        return next(s for s in self.project if s.mixes)

    @property
    def width(self) -> int:
        return self.mixing.nbr.shape[1]


def emit(block: DataFrame, vectors: DataFrame, fn: Callable[[list[Column], list[Column] | None, dict[str, Column]], list[Column]], dims: int, reads_dst: bool = False) -> DataFrame:
    """A message m0.. per edge: ``fn(source columns, destination columns or None, edge columns)``.

    Destination vectors are joined only if ``fn`` reads them.
    """
    rows = block.join(vectors.select("batch", F.col("node").alias("src"), F.col("x").alias("_xs")), ["batch", "src"])
    own = None
    if reads_dst:
        rows = rows.join(vectors.select("batch", F.col("node").alias("dst"), F.col("x").alias("_xd")), ["batch", "dst"])
        own = [F.get("_xd", F.lit(j)) for j in range(dims)]
    out = fn([F.get("_xs", F.lit(j)) for j in range(dims)], own, {c: F.col(c) for c in block.columns})
    return rows.select("batch", "dst", *[c.alias(f"m{j}") for j, c in enumerate(out)])


def fold(messages: DataFrame, how: str, dims: int) -> DataFrame:
    """One vector m0.. per destination; partial below the exchange."""
    return messages.groupBy("batch", "dst").agg(*[FOLDS[how](f"m{j}").alias(f"m{j}") for j in range(dims)])


def project(own: list[Column], folded: list[Column], steps: list[Step], lo: int = 0) -> list[Column]:
    """Partial output columns from a node's own and folded dims ``lo`` onwards."""
    width, mixed = len(own), None
    for s in steps:
        if s.mixes:
            p, q = models.product(own, s.own[lo : lo + width]), models.product(folded, s.nbr[lo : lo + width])
            mixed = [a + b for a, b in zip(p, q, strict=True)]
        elif mixed is None:
            own, folded = s.run(own), s.run(folded)
        else:
            mixed = s.run(mixed)
    return mixed


def merge(partials: DataFrame, width: int, op: str = "sum", first_layer: bool = True) -> DataFrame:
    """Join the partial outputs of all slices; nothing to do above the first layer."""
    return execution.merge(partials, width, op) if first_layer else partials


def finish(merged: DataFrame, layer: Layer) -> DataFrame:
    return models.finish(merged, models.Layer("sage", layer.mixing.nbr, layer.mixing.own, act=layer.finish))


@dataclass
class Program:
    """Layers from the farthest block to the seeds; the last one's output is the embedding."""

    layers: list[Layer]

    def _cut(self, block: DataFrame, nodes: DataFrame, vectors: DataFrame, layer: Layer, lo: int, width: int) -> DataFrame:
        """A layer's partial outputs from vectors (batch, node, x) that hold dims ``lo`` to ``lo + width``."""
        sent = fold(emit(block, vectors, layer.message or (lambda x, own, edge: x), width, layer.reads_dst), layer.fold, width)
        rows = nodes.join(vectors, ["batch", "node"]).join(sent.withColumnRenamed("dst", "node"), ["batch", "node"], "left")
        own, folded = [F.get("x", F.lit(j)) for j in range(width)], [F.coalesce(f"m{j}", F.lit(0.0)) for j in range(width)]
        return rows.select("batch", F.col("node").alias("dst"), *[c.alias(f"z{h}") for h, c in enumerate(project(own, folded, layer.project, lo))])

    def embed(self, blocks: list[DataFrame], start: DataFrame, sliced: DataFrame, n: int) -> DataFrame:
        """(batch, node, x) of the seeds; layer 1 runs on the slices, the others on the owners."""
        h = None
        for i, (block, nodes, layer) in enumerate(zip(blocks, execution.frontiers(blocks, start), self.layers, strict=True)):
            if i == 0:
                below = nodes.select("batch", "node").union(block.select("batch", "src")).distinct()
                parts = None
                for s, (lo, width) in enumerate(layout.widths(layer.mixing.nbr.shape[0], n)):
                    own = sliced.where(F.col("slice") == s).select("node", "x").join(execution.ship(below), "node")
                    part = self._cut(block, nodes, own, layer, lo, width)
                    parts = part if parts is None else parts.union(part)
                merged = merge(parts, layer.width, layer.merge)
            else:
                merged = merge(self._cut(block, nodes, h.select("batch", "node", "x"), layer, 0, layer.mixing.nbr.shape[0]), layer.width, layer.merge, first_layer=False)
            h = finish(merged, layer)
        return h.select("batch", "node", "x")

    def explain_cost(self, shape: cost.Shape) -> list[tuple[str, str, str, int]]:
        """What each strategy would move for a minibatch of these sizes."""
        return cost.rows(shape)
