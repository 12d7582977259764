"""Layers and models.

A linear-fold layer is a sum over terms (dst, src, a, b): the source's vector times a * own + b * nbr.  SAGE has a
self term (a = 1) and neighbour terms (b = 1 / neighbours); GCN has b = 1 / sqrt(degrees) on self and neighbours.
What follows the sum (bias, non-linearity) is the layer's finish.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass
class Layer:
    """One layer: ``kind`` sage, gcn or max; ``own`` and ``nbr`` are (in, out) weights; ``own`` is None for gcn."""

    kind: str
    nbr: np.ndarray
    own: np.ndarray | None = None
    bias: np.ndarray | None = None
    act: str = "relu"

    @property
    def width(self) -> int:
        return self.nbr.shape[1]


def dyadic_weights(rows: int, cols: int, salt: int) -> np.ndarray:
    """Weights in sixteenths from a formula that SQL shares, for exact tests."""
    r, c = np.arange(rows)[:, None], np.arange(cols)[None, :]
    return ((r * 31 + c * 17 + salt * 7 + (r * c) % 5) % 33 - 16) / 16.0


def dyadic_weights_sql(rows: int, cols: int, salt: int) -> str:
    return f"select j, h, ((j * 31 + h * 17 + {salt * 7} + (j * h) % 5) % 33 - 16) / 16.0 as w from range({rows}) r(j), range({cols}) c(h)"


def glorot(rows: int, cols: int, rng: np.random.Generator) -> np.ndarray:
    bound = np.sqrt(6.0 / (rows + cols))
    return rng.uniform(-bound, bound, (rows, cols))


def build(kind: str, widths: list[int], seed: int | None = None, shared: bool = False) -> list[Layer]:
    """Layers of "sage", "sage_pool", "gcn" or "sgcn" over ``widths`` (features, hidden..., classes).

    Without ``seed`` weights are dyadic, else Glorot uniform.  SGCN is GCN without inner non-linearities; ``shared`` uses one map for both sides of SAGE.
    """
    rng = np.random.default_rng(seed)
    out = []
    for i, (f, h) in enumerate(zip(widths[:-1], widths[1:], strict=True)):
        make = (lambda salt, f=f, h=h: dyadic_weights(f, h, salt)) if seed is None else (lambda salt, f=f, h=h: glorot(f, h, rng))
        last = i == len(widths) - 2
        act = "none" if last or kind == "sgcn" else "relu"
        if kind in ("gcn", "sgcn"):
            out.append(Layer("gcn", make(2 * i + 1), act=act))
        else:
            nbr = make(2 * i + 1)
            out.append(Layer("max" if kind == "sage_pool" else "sage", nbr, nbr if shared else make(2 * i + 2), act=act))
    return out


def terms(block: DataFrame, dst_nodes: DataFrame, kind: str, degrees: DataFrame | None = None) -> DataFrame:
    """(batch, dst, src, a, b) of a block; ``dst_nodes(batch, node)`` are all nodes that want an output.

    A node without in-neighbours keeps its self term.  For gcn ``degrees(node, indeg)`` are graph degrees of sources, the
    destination's degree is its block degree; without ``degrees`` block degrees stand for both (full graphs).
    """
    deg = block.groupBy("batch", "dst").agg(F.count("*").alias("deg"))
    own = dst_nodes.select("batch", F.col("node").alias("dst")).join(deg, ["batch", "dst"], "left").withColumn("deg", F.coalesce("deg", F.lit(0)))
    if kind != "gcn":
        neighbours = block.join(deg, ["batch", "dst"]).select("batch", "dst", "src", F.lit(0.0).alias("a"), (F.lit(1.0) / F.col("deg")).alias("b"))
        return own.select("batch", "dst", F.col("dst").alias("src"), F.lit(1.0).alias("a"), F.lit(0.0).alias("b")).union(neighbours)
    source = own.select("batch", F.col("dst").alias("src"), F.col("deg").alias("sdeg")) if degrees is None else degrees.select(F.col("node").alias("src"), F.col("indeg").alias("sdeg"))
    on = ["batch", "src"] if degrees is None else ["src"]
    pairs = block.select("batch", "dst", "src").union(own.select("batch", "dst", F.col("dst").alias("src")))
    both = pairs.join(own, ["batch", "dst"]).join(source, on, "left").withColumn("sdeg", F.coalesce("sdeg", F.lit(0)))
    return both.select("batch", "dst", "src", F.lit(0.0).alias("a"), (F.lit(1.0) / F.sqrt((F.col("deg") + 1.0) * (F.col("sdeg") + 1.0))).alias("b"))


def product(x: list[Column], weights: np.ndarray) -> list[Column]:
    """Generated columns of a row vector times a matrix; zero weights are left out."""
    out = []
    for h in range(weights.shape[1]):
        parts = [xj * F.lit(float(weights[j, h])) for j, xj in enumerate(x) if weights[j, h]]
        total = F.lit(0.0)
        for p in parts:
            total = total + p
        out.append(total)
    return out


ACTIVATIONS: dict[str, Callable[[Column], Column]] = {
    "none": lambda z: z,
    "relu": lambda z: F.greatest(z, F.lit(0.0)),
    "leaky_relu": lambda z: F.when(z > 0, z).otherwise(z * 0.2),
    "sigmoid": lambda z: F.lit(1.0) / (F.exp(-z) + 1.0),
    "tanh": F.tanh,
}


def finish(merged: DataFrame, layer: Layer) -> DataFrame:
    """(batch, node, x): bias once, then the non-linearity, on merged sums z0..; ``p`` keeps the pre-activation."""
    z = [F.col(f"z{h}") + F.lit(float(layer.bias[h])) if layer.bias is not None else F.col(f"z{h}") for h in range(layer.width)]
    return merged.select("batch", F.col("dst").alias("node"), F.array(*[ACTIVATIONS[layer.act](c) for c in z]).alias("x"), F.array(*z).alias("p"))
