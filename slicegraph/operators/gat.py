"""Graph attention under slicing, in two forms.

Form A merges every source's transformed vector before attention.  Form B first merges only two scalars per head and node
(the attention vectors folded through the weights), sends the softmax back, folds the raw slices by it and merges at the destinations alone.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slicegraph.operators import layout, models


@dataclass
class GatLayer:
    """Weights (heads, in, width), attention vectors a for the destination and b for the source (heads, width)."""

    weights: np.ndarray
    a: np.ndarray
    b: np.ndarray
    mean: bool = False
    slope: float = 0.2
    act: str = "relu"

    @property
    def heads(self) -> int:
        return self.weights.shape[0]

    @property
    def width(self) -> int:
        return self.weights.shape[2]


def build(f: int, heads: int, width: int, salt: int = 0, mean: bool = False, act: str = "relu") -> GatLayer:
    w = np.stack([models.dyadic_weights(f, width, salt + t) for t in range(heads)])
    a = np.stack([models.dyadic_weights(1, width, salt + 50 + t)[0] for t in range(heads)])
    b = np.stack([models.dyadic_weights(1, width, salt + 90 + t)[0] for t in range(heads)])
    return GatLayer(w, a / 4, b / 4, mean, act=act)


def with_self(block: DataFrame, nodes: DataFrame) -> DataFrame:
    own = nodes.select("batch", F.col("node").alias("dst"), F.col("node").alias("src"))
    return block.select("batch", "dst", "src").union(own).distinct()


def _sliced(sliced: DataFrame, n: int, f: int, make) -> DataFrame:
    """Sum over slices of the columns that ``make(x, lo, width)`` gives, per node."""
    branches = []
    for s, (lo, width) in enumerate(layout.widths(f, n)):
        x = [F.get("x", F.lit(j)) for j in range(width)]
        branches.append(sliced.where(F.col("slice") == s).select("node", *[c.alias(f"v{i}") for i, c in enumerate(make(x, lo, width))]))
    both = reduce(DataFrame.union, branches)
    return both.groupBy("node").agg(*[F.sum(c).alias(c) for c in both.columns[1:]])


def _attention(pairs: DataFrame, scores: DataFrame, heads: int, slope: float) -> DataFrame:
    """(batch, dst, src, alpha0..): softmax over each destination's sources of leaky(dst score + src score)."""
    left = scores.select(F.col("node").alias("dst"), *[F.col(f"l{t}") for t in range(heads)])
    right = scores.select(F.col("node").alias("src"), *[F.col(f"r{t}") for t in range(heads)])
    rows = pairs.join(left, "dst").join(right, "src")
    e = [F.col(f"l{t}") + F.col(f"r{t}") for t in range(heads)]
    rows = rows.select("batch", "dst", "src", *[F.when(x > 0, x).otherwise(x * slope).alias(f"e{t}") for t, x in enumerate(e)])
    own = Window.partitionBy("batch", "dst")
    rows = rows.select("batch", "dst", "src", *[F.exp(F.col(f"e{t}") - F.max(f"e{t}").over(own)).alias(f"e{t}") for t in range(heads)])
    return rows.select("batch", "dst", "src", *[(F.col(f"e{t}") / F.sum(f"e{t}").over(own)).alias(f"alpha{t}") for t in range(heads)])


def _output(sums: DataFrame, layer: GatLayer) -> DataFrame:
    cols = [[F.col(f"z{t}_{i}") for i in range(layer.width)] for t in range(layer.heads)]
    flat = [sum(cols[t][i] for t in range(layer.heads)) / layer.heads for i in range(layer.width)] if layer.mean else [c for head in cols for c in head]
    return sums.select("batch", F.col("dst").alias("node"), F.array(*[models.ACTIVATIONS[layer.act](c) for c in flat]).alias("x"))


def form_a(block: DataFrame, nodes: DataFrame, sliced: DataFrame, layer: GatLayer, n: int) -> DataFrame:
    """Merge before attention: heads * width numbers for every layer-0 node."""
    f, pairs = layer.weights.shape[1], with_self(block, nodes)
    flat = np.concatenate(list(layer.weights), axis=1)
    z = _sliced(sliced, n, f, lambda x, lo, width: models.product(x, flat[lo : lo + width]))
    cols = lambda t: [F.col(f"v{t * layer.width + i}") for i in range(layer.width)]
    dot = lambda t, v: sum((c * float(w) for c, w in zip(cols(t), v[t], strict=True)), F.lit(0.0))
    scores = z.select("node", *[dot(t, layer.a).alias(f"l{t}") for t in range(layer.heads)], *[dot(t, layer.b).alias(f"r{t}") for t in range(layer.heads)])
    alpha = _attention(pairs, scores, layer.heads, layer.slope).join(z.withColumnRenamed("node", "src"), "src")
    sums = alpha.groupBy("batch", "dst").agg(*[F.sum(F.col(f"alpha{t}") * c).alias(f"z{t}_{i}") for t in range(layer.heads) for i, c in enumerate(cols(t))])
    return _output(sums, layer)


def form_b(block: DataFrame, nodes: DataFrame, sliced: DataFrame, layer: GatLayer, n: int) -> DataFrame:
    """Two merges: scalars at all layer-0 nodes, vectors at the destinations only."""
    f, pairs = layer.weights.shape[1], with_self(block, nodes)
    folded = np.concatenate([np.einsum("tfw,tw->ft", layer.weights, layer.a), np.einsum("tfw,tw->ft", layer.weights, layer.b)], axis=1)
    s = _sliced(sliced, n, f, lambda x, lo, width: models.product(x, folded[lo : lo + width]))
    scores = s.select("node", *[F.col(f"v{t}").alias(f"l{t}") for t in range(layer.heads)], *[F.col(f"v{layer.heads + t}").alias(f"r{t}") for t in range(layer.heads)])
    alpha = _attention(pairs, scores, layer.heads, layer.slope)
    branches = []
    for k, (lo, width) in enumerate(layout.widths(f, n)):
        rows = sliced.where(F.col("slice") == k).select(F.col("node").alias("src"), "x").join(alpha, "src")
        x = [F.get("x", F.lit(j)) for j in range(width)]
        z = [F.col(f"alpha{t}") * c for t in range(layer.heads) for c in models.product(x, layer.weights[t, lo : lo + width])]
        branches.append(rows.select("batch", "dst", *[c.alias(f"z{i // layer.width}_{i % layer.width}") for i, c in enumerate(z)]))
    both = reduce(DataFrame.union, branches)
    return _output(both.groupBy("batch", "dst").agg(*[F.sum(c).alias(c) for c in both.columns[2:]]), layer)


def upper(block: DataFrame, nodes: DataFrame, h: DataFrame, layer: GatLayer) -> DataFrame:
    """A later layer on the owners: the same arithmetic with one slice, per batch."""
    feats = h.select(F.concat_ws("-", "batch", "node").alias("key"), "batch", "node", "x")
    pairs = with_self(block, nodes).select(F.lit(0).alias("batch"), F.concat_ws("-", "batch", "dst").alias("dst"), F.concat_ws("-", "batch", "src").alias("src"))
    one = feats.select(F.col("key").alias("node"), F.lit(0).alias("slice"), "x")
    keyed = nodes.select(F.lit(0).alias("batch"), F.concat_ws("-", "batch", "node").alias("node"))
    out = form_a(pairs, keyed, one, layer, 1)
    return out.select(F.split_part("node", F.lit("-"), F.lit(1)).cast("long").alias("batch"), F.split_part("node", F.lit("-"), F.lit(2)).cast("long").alias("node"), "x")


# -- backward --------------------------------------------------------------------


def backward(block: DataFrame, nodes: DataFrame, sliced: DataFrame, layer: GatLayer, n: int, g: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Gradients (weights, a, b) of a first layer with concatenated heads, from (batch, node, g) at its output.

    Vectors are merged at the sources as in form A; the gradient of every source's vector then goes to the slices, each of which
    makes its own rows of the weights.  Only weight-sized sums reach the driver.
    """
    if layer.mean:
        raise ValueError("a first layer concatenates its heads")
    f, heads, width, pairs = layer.weights.shape[1], layer.heads, layer.width, with_self(block, nodes)
    flat, k = np.concatenate(list(layer.weights), axis=1), heads * width
    z = _sliced(sliced, n, f, lambda x, lo, w: models.product(x, flat[lo : lo + w]))
    dot = lambda name, t, v: sum((F.col(f"{name}{t * width + i}") * float(v[t, i]) for i in range(width)), F.lit(0.0))
    scores = z.select("node", *[dot("v", t, layer.a).alias(f"l{t}") for t in range(heads)], *[dot("v", t, layer.b).alias(f"r{t}") for t in range(heads)])
    alpha = _attention(pairs, scores, heads, layer.slope)
    at_src = z.select(F.col("node").alias("src"), *[F.col(f"v{c}").alias(f"zs{c}") for c in range(k)])
    at_dst = z.select(F.col("node").alias("dst"), *[F.col(f"v{c}").alias(f"zd{c}") for c in range(k)])
    rows = alpha.join(at_src, "src").join(at_dst, "dst")
    sums = rows.groupBy("batch", "dst").agg(*[F.sum(F.col(f"alpha{c // width}") * F.col(f"zs{c}")).alias(f"p{c}") for c in range(k)])
    back = sums.join(g.select("batch", F.col("node").alias("dst"), "g"), ["batch", "dst"])
    through = (lambda c: F.when(F.col(f"p{c}") > 0, F.get("g", F.lit(c))).otherwise(0.0)) if layer.act == "relu" else (lambda c: F.get("g", F.lit(c)))
    rows = rows.join(back.select("batch", "dst", *[through(c).alias(f"d{c}") for c in range(k)]), ["batch", "dst"])
    own = Window.partitionBy("batch", "dst")
    for t in range(heads):
        rows = rows.withColumn(f"s{t}", sum((F.col(f"d{t * width + i}") * F.col(f"zs{t * width + i}") for i in range(width)), F.lit(0.0)))
        rows = rows.withColumn(f"de{t}", F.col(f"alpha{t}") * (F.col(f"s{t}") - F.sum(F.col(f"alpha{t}") * F.col(f"s{t}")).over(own)))
        pre = sum((F.col(f"zd{t * width + i}") * float(layer.a[t, i]) + F.col(f"zs{t * width + i}") * float(layer.b[t, i]) for i in range(width)), F.lit(0.0))
        rows = rows.withColumn(f"pre{t}", F.col(f"de{t}") * F.when(pre > 0, 1.0).otherwise(layer.slope))
    vectors = rows.agg(*[F.sum(F.col(f"pre{c // width}") * F.col(f"zd{c}")).alias(f"a{c}") for c in range(k)], *[F.sum(F.col(f"pre{c // width}") * F.col(f"zs{c}")).alias(f"b{c}") for c in range(k)]).first()
    to_src = [F.col(f"alpha{c // width}") * F.col(f"d{c}") + F.col(f"pre{c // width}") * float(layer.b[c // width, c % width]) for c in range(k)]
    to_dst = [F.col(f"pre{c // width}") * float(layer.a[c // width, c % width]) for c in range(k)]
    dz = rows.select(F.col("src").alias("node"), *[x.alias(f"d{c}") for c, x in enumerate(to_src)]).union(rows.select("dst", *to_dst))
    dz = dz.groupBy("node").agg(F.array(*[F.sum(f"d{c}") for c in range(k)]).alias("d"))
    weights = np.zeros((f, k))
    for s, (lo, _) in enumerate(layout.widths(f, n)):
        wide = sliced.where(F.col("slice") == s).select("node", "x").join(dz, "node").select("d", F.posexplode("x").alias("j", "v"))
        for r in wide.groupBy("j").agg(*[F.sum(F.col("v") * F.get("d", F.lit(c))).alias(f"w{c}") for c in range(k)]).collect():
            weights[lo + r.j] = [r[f"w{c}"] for c in range(k)]
    a, b = (np.array([vectors[f"{name}{c}"] for c in range(k)]).reshape(heads, width) for name in "ab")
    return np.stack([weights[:, t * width : (t + 1) * width] for t in range(heads)]), a, b


def dense(pairs: list[tuple[int, int]], x: dict[int, np.ndarray], layer: GatLayer) -> dict[int, np.ndarray]:
    """Single-machine forward pass on (dst, src) pairs that include self pairs."""
    z = {v: np.einsum("f,tfw->tw", q, layer.weights) for v, q in x.items()}
    near: dict[int, list[int]] = {}
    for v, u in pairs:
        near.setdefault(v, []).append(u)
    out = {}
    for v, us in near.items():
        e = np.array([[layer.a[t] @ z[v][t] + layer.b[t] @ z[u][t] for u in us] for t in range(layer.heads)])
        e = np.where(e > 0, e, e * layer.slope)
        w = np.exp(e - e.max(axis=1, keepdims=True))
        w /= w.sum(axis=1, keepdims=True)
        p = np.array([sum(w[t, i] * z[u][t] for i, u in enumerate(us)) for t in range(layer.heads)])
        p = p.mean(axis=0) if layer.mean else p.ravel()
        out[v] = np.maximum(p, 0) if layer.act == "relu" else p
    return out
