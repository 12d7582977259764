"""Losses, closed-form backward passes, optimisers and the training loop."""

from __future__ import annotations

import time
from collections import deque
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicegraph.operators import execution, layout, models, schedule
from slicegraph.operators.models import Layer
from slicegraph.plans.shared import discard, materialise


# -- tasks ---------------------------------------------------------------------


def node_classification(z: DataFrame, labels: DataFrame, classes: int) -> DataFrame:
    """(batch, node, y, pred, loss, delta): softmax cross-entropy; delta is its gradient at the seeds, over the batch's size."""
    rows = z.join(labels.select("node", "y"), "node")
    top = F.array_max("x")
    e = F.transform("x", lambda v: F.exp(v - top))
    total = F.aggregate(e, F.lit(0.0), lambda a, v: a + v)
    p = F.transform(e, lambda v: v / total)
    size = z.groupBy("batch").agg(F.count("*").alias("size"))
    rows = rows.join(F.broadcast(size) if size.limit(1_000_001).count() <= 1_000_000 else size, "batch")
    delta = F.transform(p, lambda v, i: (v - F.when(i == F.col("y"), 1.0).otherwise(0.0)) / F.col("size"))
    return rows.select("batch", "node", "y", (F.array_position("x", top) - 1).cast("int").alias("pred"), (-F.log(F.get(p, F.col("y")))).alias("loss"), delta.alias("delta"))


def negatives(edges: DataFrame, nodes: DataFrame, ratio: int, seed: int = 42) -> DataFrame:
    """``ratio`` hash-drawn targets for every edge's source, less those that are edges; nodes must be numbered from 0."""
    n = nodes.agg((F.max("node") + 1).alias("n"))
    drawn = edges.select("src", "dst", F.explode(F.sequence(F.lit(1), F.lit(ratio))).alias("t")).crossJoin(F.broadcast(n))
    mixed = F.pmod(F.col("src") * 7919 + F.col("dst") * 104_729 + F.col("t") * 1_299_709 + seed, F.col("n"))
    return drawn.select("src", mixed.alias("dst")).where("src != dst").distinct().join(edges, ["src", "dst"], "left_anti")


NEGATIVES_SQL = "select distinct src, (src * 7919 + dst * 104729 + t * 1299709 + 42) % (select max(node) + 1 from nodes) as dst from edges, range(1, {top}) r(t)"


#: Blocks that sources are dealt to, edges that a task packs at once, rows that leave a task at once.
SOURCE_BLOCKS, PACKED_EDGES, ROWS_OUT = 1 << 10, 1_000_000, 1 << 16


def labelled_pairs(edges: DataFrame, nodes: DataFrame, ratio: int, seed: int = 42) -> DataFrame:
    """(src, dst, y): every edge once with y = 1, and its :func:`negatives` with y = 0.

    Both depend on a source's edges alone, so edges are exchanged once, by a hash of their source, in packed blocks; they may repeat.
    A task labels block after block, so nothing is sorted or aggregated on disk.  An edge with a null end is none.
    """
    last = nodes.agg(F.max("node").alias("last")).first().last
    n = None if last is None else last + 1
    blocks = edges.where("src is not null and dst is not null").select(F.col("src").cast("long"), F.col("dst").cast("long")).mapInArrow(_packed, "src_block int, n int, data binary")
    return blocks.repartition("src_block").sortWithinPartitions("src_block").mapInArrow(lambda rows: _labelled(rows, n, ratio, seed), "src long, dst long, y int")


def _firsts(*sorted_by: np.ndarray) -> np.ndarray:
    """Where rows that are in order differ from the row before."""
    new = np.ones(len(sorted_by[0]), bool)
    new[1:] = np.any([c[1:] != c[:-1] for c in sorted_by], axis=0)
    return np.flatnonzero(new)


def _planes(values: np.ndarray) -> bytes:
    """Numbers of 8 bytes by planes, first bytes first: those of small numbers are zeros that a codec shortens."""
    return np.ascontiguousarray(values.view(np.uint8).reshape(-1, 8).T).tobytes()


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (src, dst) as a row for each block of sources: sorted, repeats dropped, sources as differences."""
    codec = pa.Codec("zstd")

    def blocks(rows: list) -> pa.RecordBatch:
        u, v = (np.concatenate(c) for c in zip(*rows, strict=True))
        block = ((u.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)).astype(np.int64) % SOURCE_BLOCKS
        order = np.lexsort((v, u, block))
        order = order[_firsts(u[order], v[order])]
        u, v, block = u[order], v[order], block[order]
        at = _firsts(block)
        cuts = list(zip(at, [*at[1:], len(u)], strict=True))
        data = [codec.compress(_planes(np.diff(u[i:j], prepend=0)) + _planes(v[i:j]), asbytes=True) for i, j in cuts]
        return pa.RecordBatch.from_arrays([pa.array(block[at], pa.int32()), pa.array([j - i for i, j in cuts], pa.int32()), pa.array(data, pa.binary())], ["src_block", "n", "data"])

    held, size = [], 0
    for batch in batches:
        if batch.num_rows:
            held.append([c.to_numpy() for c in batch.columns])
            size += batch.num_rows
        if size >= PACKED_EDGES:
            yield blocks(held)
            held, size = [], 0
    if size:
        yield blocks(held)


def _labelled(batches: Iterator[pa.RecordBatch], n: int | None, ratio: int, seed: int) -> Iterator[pa.RecordBatch]:
    """(src, dst, y) of each block's edges and of the targets drawn for them among 0..n-1."""
    codec = pa.Codec("zstd")

    def unpacked(size: int, data: pa.BinaryScalar) -> np.ndarray:
        raw = np.frombuffer(codec.decompress(data.as_buffer(), 16 * size), np.uint8)
        u, v = (np.ascontiguousarray(half.reshape(8, -1).T).view(np.int64).ravel() for half in (raw[: 8 * size], raw[8 * size :]))
        return np.stack((np.cumsum(u), v))

    def told(held: list) -> Iterator[pa.RecordBatch]:
        u, v = np.concatenate(held, axis=1)
        order = np.lexsort((v, u))
        order = order[_firsts(u[order], v[order])]
        u, v = u[order], v[order]
        rows = [np.stack((u, v, np.ones_like(u)))]
        if n is not None and (max(abs(int(u.min())), abs(int(u.max()))) * 7919 + max(abs(int(v.min())), abs(int(v.max()))) * 104_729 + ratio * 1_299_709 + abs(seed)) >> 63:
            raise OverflowError("node numbers are too large to draw from")
        for t in range(1, ratio + 1) if n is not None else ():
            drawn = (u * 7919 + v * 104_729 + t * 1_299_709 + seed) % n
            rows.append(np.stack((u, drawn, np.zeros_like(u)))[:, drawn != u])
        u, v, y = np.concatenate(rows, axis=1)
        # An edge comes before an equal draw.
        order = np.lexsort((-y, v, u))
        order = order[_firsts(u[order], v[order])]
        for i in range(0, len(order), ROWS_OUT):
            at = order[i : i + ROWS_OUT]
            yield pa.RecordBatch.from_arrays([pa.array(u[at]), pa.array(v[at]), pa.array(y[at], pa.int32())], ["src", "dst", "y"])

    block, held = None, []
    for batch in batches:
        for key, size, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            if key != block and held:
                yield from told(held)
                held = []
            block = key
            held.append(unpacked(size, data))
    if held:
        yield from told(held)


def link_prediction(z: DataFrame, positive: DataFrame, negative: DataFrame) -> DataFrame:
    """(src, dst, y, score, loss): dot products of embeddings with logistic loss."""
    return score_pairs(z, positive.select("src", "dst", F.lit(1).alias("y")).union(negative.select("src", "dst", F.lit(0))))


def score_pairs(z: DataFrame, pairs: DataFrame, most: int = 1 << 14) -> DataFrame:
    """:func:`link_prediction` of ``pairs(src, dst, y)``.

    Up to ``most`` different embeddings are numbered and sent to every task; pairs then meet the numbers of their ends and no vector moves.
    """
    vectors = [r.x for r in z.select("x").distinct().limit(most + 1).collect()]
    if not 0 < len(vectors) <= most or None in vectors or len({len(x) for x in vectors}) > 1 or any(v is None for x in vectors for v in x):
        left, right = z.select(F.col("node").alias("src"), F.col("x").alias("u")), z.select(F.col("node").alias("dst"), F.col("x").alias("v"))
        score = F.aggregate(F.zip_with("u", "v", lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
        rows = pairs.join(left, "src").join(right, "dst").select("src", "dst", "y", score.alias("score"))
    else:
        x = np.array(vectors, float)
        numbers = z.sparkSession.createDataFrame(list(enumerate(vectors)), f"code int, x {z.schema['x'].dataType.simpleString()}")
        codes = materialise(z.join(F.broadcast(numbers), "x").select("node", "code"), "codes")
        codes = F.broadcast(codes) if codes.limit(2_000_001).count() <= 2_000_000 else codes

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                u, v = (b.column(i).to_numpy() for i in (3, 4))
                yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(np.einsum("ij,ij->i", x[u], x[v]))], ["src", "dst", "y", "score"])

        told = pairs.join(codes.select(F.col("node").alias("src"), F.col("code").alias("u")), "src").join(codes.select(F.col("node").alias("dst"), F.col("code").alias("v")), "dst")
        rows = told.select("src", "dst", "y", "u", "v").mapInArrow(run, ", ".join(f"{c} {pairs.schema[c].dataType.simpleString()}" for c in ("src", "dst", "y")) + ", score double")
    return rows.withColumn("loss", F.log1p(F.exp(-F.abs("score"))) + F.greatest(F.when(F.col("y") == 1, -F.col("score")).otherwise(F.col("score")), F.lit(0.0)))


def graph_readout(z: DataFrame, groups: DataFrame, width: int) -> DataFrame:
    """Mean vector of every group: (grp, x0..)."""
    return z.join(groups, "node").groupBy("grp").agg(*[F.avg(F.get("x", F.lit(j))).alias(f"x{j}") for j in range(width)])


# -- backward --------------------------------------------------------------------


def _rows_of(h: DataFrame, rows: DataFrame, delta: DataFrame, on: list[str]) -> DataFrame:
    """Terms with the source's vector ``x`` and the destination's ``d``."""
    return rows.join(delta.select("batch", F.col("node").alias("dst"), "d"), ["batch", "dst"]).join(h, on)


def weight_rows(joined: DataFrame, layer: Layer, lo: int) -> DataFrame:
    """Gradient rows (dim, n0.., s0..): sums over terms of b and a times the source's value times delta.

    Partial sums are taken below the exchange, which carries a row per dim and task.
    """
    wide = joined.select("a", "b", "d", F.posexplode("x").alias("j", "v"))
    parts = [F.sum(F.col("b") * F.col("v") * F.get("d", F.lit(h))).alias(f"n{h}") for h in range(layer.width)]
    if layer.own is not None:
        parts += [F.sum(F.col("a") * F.col("v") * F.get("d", F.lit(h))).alias(f"s{h}") for h in range(layer.width)]
    return wide.groupBy((F.col("j") + lo).alias("dim")).agg(*parts)


def _gathered(rows: DataFrame, layer: Layer) -> dict[str, np.ndarray]:
    """Weight-sized sums to the driver."""
    out = {"nbr": np.zeros_like(layer.nbr, dtype=float)}
    if layer.own is not None:
        out["own"] = np.zeros_like(layer.own, dtype=float)
    for r in rows.collect():
        out["nbr"][r.dim] += [r[f"n{h}"] for h in range(layer.width)]
        if layer.own is not None:
            out["own"][r.dim] += [r[f"s{h}"] for h in range(layer.width)]
    return out


def _through(h: DataFrame, act: str, g: DataFrame) -> DataFrame:
    """Delta at a layer's pre-activation ``p`` from the gradient ``g`` at its output."""
    rows = h.select("batch", "node", "p").join(g, ["batch", "node"])
    if act == "relu":
        return rows.select("batch", "node", F.zip_with("g", "p", lambda a, p: F.when(p > 0, a).otherwise(F.lit(0.0))).alias("d"))
    if act == "none":
        return rows.select("batch", "node", F.col("g").alias("d"))
    raise ValueError(act)


def first_forward(strategy: str, rows: DataFrame, sliced: DataFrame, feats: DataFrame, layer: Layer, n: int) -> DataFrame:
    """Activations of layer 1: slice by slice ("hybrid") or on fetched vectors ("pull")."""
    if strategy == "hybrid":
        return models.finish(execution.merge(execution.slice_partials(execution.ship(rows), sliced, layer, n), layer.width), layer)
    nodes = rows.select("batch", F.col("src").alias("node")).distinct()
    pulled = feats.join(nodes, "node").select("batch", F.col("node").alias("src"), "x")
    return models.finish(execution.merge(execution.partials(rows.join(pulled, ["batch", "src"]), layer, 0, layer.nbr.shape[0]), layer.width), layer)


def forward_kept(strategy: str, rows: list[DataFrame], sliced: DataFrame, feats: DataFrame, layers: list[Layer], n: int, keep: Callable[[DataFrame, str], DataFrame]) -> list[DataFrame]:
    """Activations of every layer, each kept by ``keep`` for the backward pass."""
    return upper_forward(keep(first_forward(strategy, rows[0], sliced, feats, layers[0], n), "layer1"), rows, layers, keep)


def upper_forward(first: DataFrame, rows: list[DataFrame], layers: list[Layer], keep: Callable[[DataFrame, str], DataFrame]) -> list[DataFrame]:
    """Activations of every layer from those of the first, on the owners."""
    out = [first]
    for i, (r, layer) in enumerate(zip(rows[1:], layers[1:], strict=True), 2):
        out.append(keep(execution.upper(out[-1], r, layer), f"layer{i}"))
    return out


def upper_backward(rows: list[DataFrame], kept: list[DataFrame], layers: list[Layer], delta: DataFrame) -> tuple[list[dict[str, np.ndarray]], DataFrame]:
    """Gradients of layers 2 and up (layer 1's is left empty) and the error (batch, node, d) at layer 1's pre-activation, on the owners."""
    grads: list[dict[str, np.ndarray]] = [{} for _ in layers]
    g = delta
    for i in reversed(range(1, len(layers))):
        layer = layers[i]
        d = _through(kept[i], layer.act, g)
        below = kept[i - 1].select("batch", F.col("node").alias("src"), "x")
        joined = _rows_of(below, rows[i], d, ["batch", "src"])
        grads[i] = _gathered(weight_rows(joined, layer, 0), layer)
        back = models.product([F.get("d", F.lit(h)) for h in range(layer.width)], layer.nbr.T)
        own = models.product([F.get("d", F.lit(h)) for h in range(layer.width)], layer.own.T) if layer.own is not None else None
        sent = rows[i].join(d.withColumnRenamed("node", "dst"), ["batch", "dst"])
        parts = [F.col("b") * c if own is None else F.col("a") * own[j] + F.col("b") * c for j, c in enumerate(back)]
        sums = sent.select("batch", F.col("src").alias("node"), *[c.alias(f"g{j}") for j, c in enumerate(parts)]).groupBy("batch", "node").agg(*[F.sum(f"g{j}").alias(f"g{j}") for j in range(len(parts))])
        g = sums.select("batch", "node", F.array(*[f"g{j}" for j in range(len(parts))]).alias("g"))
    return grads, _through(kept[0], layers[0].act, g)


def first_backward(strategy: str, rows: DataFrame, d: DataFrame, sliced: DataFrame, feats: DataFrame, layer: Layer, n: int) -> dict[str, np.ndarray]:
    """Gradient of layer 1: errors go to all slices ("hybrid"), each of which makes its own rows of the weights, or whole vectors are pulled ("pull")."""
    if strategy != "hybrid":
        return _gathered(weight_rows(_rows_of(feats.select(F.col("node").alias("src"), "x"), rows, d, ["src"]), layer, 0), layer)
    sent = execution.ship(rows.join(d.withColumnRenamed("node", "dst"), ["batch", "dst"]))
    cuts = [weight_rows(sliced.where(F.col("slice") == s).select(F.col("node").alias("src"), "x").join(sent, "src"), layer, lo) for s, (lo, _) in enumerate(layout.widths(layer.nbr.shape[0], n))]
    return _gathered(reduce(DataFrame.union, cuts), layer)


def backward(strategy: str, rows: list[DataFrame], kept: list[DataFrame], sliced: DataFrame, feats: DataFrame, layers: list[Layer], n: int, delta: DataFrame) -> list[dict[str, np.ndarray]]:
    """Gradients of all layers' weights, from (batch, node, g) at the seeds."""
    grads, d = upper_backward(rows, kept, layers, delta)
    grads[0] = first_backward(strategy, rows[0], d, sliced, feats, layers[0], n)
    return grads


def dense(terms: list[list[tuple]], x: dict[int, np.ndarray], layers: list[Layer], seeds: list[int], y: dict[int, int] | None = None):
    """Single-machine answer on collected terms (dst, src, a, b): outputs of the seeds and, with labels, all gradients."""
    h, tape = x, []
    for rows, layer in zip(terms, layers, strict=True):
        p = {v: np.zeros(layer.width) for v, *_ in rows}
        for v, u, a, b in rows:
            p[v] = p[v] + b * h[u] @ layer.nbr + (a * h[u] @ layer.own if layer.own is not None else 0)
        tape.append((h, p))
        h = {v: np.maximum(q, 0) if layer.act == "relu" else q for v, q in p.items()}
    if y is None:
        return {v: h[v] for v in seeds}, None
    g = {}
    for v in seeds:
        e = np.exp(h[v] - h[v].max())
        g[v] = (e / e.sum() - np.eye(len(e))[y[v]]) / len(seeds)
    grads = []
    for rows, layer, (below, p) in zip(reversed(terms), reversed(layers), reversed(tape), strict=True):
        d = {v: np.where(p[v] > 0, q, 0) if layer.act == "relu" else q for v, q in g.items()}
        grad, g = {"nbr": np.zeros_like(layer.nbr)} | ({"own": np.zeros_like(layer.own)} if layer.own is not None else {}), {}
        for v, u, a, b in rows:
            if v not in d:
                continue
            grad["nbr"] = grad["nbr"] + b * np.outer(below[u], d[v])
            back = b * layer.nbr @ d[v]
            if layer.own is not None:
                grad["own"] = grad["own"] + a * np.outer(below[u], d[v])
                back = back + a * layer.own @ d[v]
            g[u] = g.get(u, 0) + back
        grads.insert(0, grad)
    return {v: h[v] for v in seeds}, grads


# -- optimisers ------------------------------------------------------------------


def sgd(layers: list[Layer], grads: list[dict[str, np.ndarray]], rate: float) -> list[Layer]:
    return [Layer(x.kind, x.nbr - rate * g["nbr"], None if x.own is None else x.own - rate * g["own"], x.bias, x.act) for x, g in zip(layers, grads, strict=True)]


class Stash:
    """The last ``delay + 1`` weight versions; a batch reads the one ``delay`` updates old (the first during warm-up)."""

    def __init__(self, layers: list[Layer], delay: int | None = 3, seed: int = 0):
        self.delay, self.rng = delay, np.random.default_rng(seed)
        self.versions: deque = deque([layers], maxlen=None if delay is None else delay + 1)

    def read(self) -> list[Layer]:
        """Without a bound (``delay`` None, kept as an ablation) any version so far."""
        return self.versions[0] if self.delay is not None else self.versions[int(self.rng.integers(len(self.versions)))]

    def commit(self, grads: list[dict[str, np.ndarray]], rate: float) -> None:
        self.versions.append(sgd(self.versions[-1], grads, rate))

    @property
    def latest(self) -> list[Layer]:
        return self.versions[-1]


def delayed_sgd(gradient: Callable[[float], float], start: float, rate: float, delay: int, steps: int) -> list[float]:
    """w(t+1) = w(t) - rate * gradient(w(t - delay)); before that many steps the first weight is read."""
    w = [start]
    for t in range(steps):
        w.append(w[t] - rate * gradient(w[max(0, t - delay)]))
    return w


def save_weights(spark, layers: list[Layer], path: str, step: int) -> None:
    rows = [(step, i, name, [float(v) for v in w.ravel()], w.shape[0], w.shape[1]) for i, x in enumerate(layers) for name, w in (("nbr", x.nbr), ("own", x.own)) if w is not None]
    spark.createDataFrame(rows, "step long, layer int, name string, w array<double>, n_rows int, n_cols int").coalesce(1).write.mode("append").parquet(path)


def load_weights(spark, like: list[Layer], path: str, step: int) -> list[Layer]:
    held = {(r.layer, r.name): np.array(r.w).reshape(r.n_rows, r.n_cols) for r in spark.read.parquet(path).where(F.col("step") == step).collect()}
    return [Layer(x.kind, held[i, "nbr"], held.get((i, "own")), x.bias, x.act) for i, x in enumerate(like)]


# -- training --------------------------------------------------------------------


def prepared(edges: DataFrame, feats: DataFrame, layers: list[Layer], batches: list[tuple[list[DataFrame], DataFrame]], f: int, n: int, test=None) -> tuple[DataFrame, list[list[DataFrame]], list[DataFrame] | None]:
    """(slices, terms of each batch, terms of ``test``), written: what :func:`train` reads, whatever the weights and the delay."""
    sliced = layout.store_slices(feats, n, f)
    held = [[materialise(t, "terms") for t in execution.all_terms(b, s, layers)] for b, s in batches]
    return sliced, held, None if test is None else [materialise(t, "terms") for t in execution.all_terms(*test, layers)]


def train(edges: DataFrame, feats: DataFrame, labels: DataFrame, layers: list[Layer], batches: list[tuple[list[DataFrame], DataFrame]], f: int, classes: int, strategy: str = "hybrid", n: int = 4, epochs: int = 5, rate: float = 0.5, delay: int | None = 0, until: float | None = None, test=None, ready=None, known: dict | None = None) -> tuple[list[Layer], list[tuple]]:
    """Epochs over ``batches`` of (blocks, seeds); returns the weights and a curve of (strategy, epoch, accuracy, loss, seconds).

    ``test`` is a like pair for held-out accuracy; ``until`` stops at that accuracy.  Driver state is weights and the curve.
    Runs on the same batches may share what is :func:`prepared` as ``ready`` and, by one dict ``known``, the loss and gradients of a batch
    under weights that an earlier update has read; ``seconds`` counts the time that these took when they were computed.
    """
    sliced, held, judged = prepared(edges, feats, layers, batches, f, n, test) if ready is None else ready
    stash, curve, begun, spared = Stash(layers, delay), [], time.perf_counter(), 0.0
    for epoch in range(1, epochs + 1):
        losses = []
        for i, rows in enumerate(held):
            now = stash.read()
            key = (strategy, i, *(w.tobytes() for x in now for w in (x.nbr, x.own) if w is not None))
            if known is not None and key in known:
                loss, grads, took = known[key]
                spared += took
            else:
                opened = time.perf_counter()
                kept = forward_kept(strategy, rows, sliced, feats, now, n, materialise)
                told = materialise(node_classification(kept[-1], labels, classes), "loss")
                loss = told.agg(F.avg("loss")).first()[0]
                grads = backward(strategy, rows, kept, sliced, feats, now, n, told.select("batch", "node", F.col("delta").alias("g")))
                discard(*kept, told)
                if known is not None:
                    known[key] = loss, grads, time.perf_counter() - opened
            losses.append(loss)
            stash.commit(grads, rate)
        accuracy = None
        if judged is not None:
            z = forward_kept(strategy, judged, sliced, feats, stash.latest, n, lambda df, _: df)[-1]
            accuracy = node_classification(z, labels, classes).agg(F.avg((F.col("pred") == F.col("y")).cast("double"))).first()[0]
        curve.append((strategy, epoch, accuracy, float(np.mean(losses)), time.perf_counter() - begun + spared))
        if until is not None and accuracy is not None and accuracy >= until:
            break
    return stash.latest, curve


def train_pipelined(sliced: DataFrame, feats: DataFrame, labels: DataFrame, layers: list[Layer], draws: list[Callable[[], tuple[list[DataFrame], DataFrame]]], classes: int, strategy: str = "hybrid", n: int = 4, rate: float = 0.5, in_flight: int = 3) -> tuple[list[Layer], list[tuple[int, int, int, float]]]:
    """One update per minibatch in the static order; returns the weights and (batch, version read, updates before its own, loss) as they happened.

    ``draws`` give (blocks, seeds) of each minibatch and are called in its first phase, so sampling overlaps with other batches' work.  A batch keeps the
    weights that it opened with for all its phases; its own update is the only thing that a phase changes, and the order of updates is that of the batches.
    """
    versions, trace = [layers], []

    def batch(i: int) -> Callable[[str, dict | None], dict]:
        def phase(name: str, state: dict | None) -> dict:
            if name == "OPEN":
                return {"version": len(versions) - 1, "weights": versions[-1]}
            now = state["weights"]
            if name == "M_FWD":
                blocks, start = draws[i]()
                state["rows"] = [materialise(t, "terms") for t in execution.all_terms([materialise(b, "block") for b in blocks], start, now)]
                state["first"] = materialise(first_forward(strategy, state["rows"][0], sliced, feats, now[0], n), "layer1")
            elif name == "D_FWD":
                state["kept"] = upper_forward(state["first"], state["rows"], now, materialise)
                state["told"] = materialise(node_classification(state["kept"][-1], labels, classes), "loss")
                state["loss"] = state["told"].agg(F.avg("loss")).first()[0]
            elif name == "D_BWD":
                state["grads"], d = upper_backward(state["rows"], state["kept"], now, state["told"].select("batch", "node", F.col("delta").alias("g")))
                state["d"] = materialise(d, "error")
            else:
                state["grads"][0] = first_backward(strategy, state["rows"][0], state["d"], sliced, feats, now[0], n)
                trace.append((i, state["version"], len(versions) - 1, state["loss"]))
                versions.append(sgd(versions[-1], state["grads"], rate))
                # Versions that no open batch can read again are let go.
                versions[:-4] = [None] * max(0, len(versions) - 4)
                discard(*state["rows"], *state["kept"], state["told"], state["d"])
                state.clear()
            return state

        return phase

    schedule.run(labels.sparkSession, [batch(i) for i in range(len(draws))], in_flight)
    return versions[-1], trace
