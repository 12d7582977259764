"""The experiment workloads on the given tables: a row per configuration.

Seconds are those of this machine; bytes come from the block sizes that were really drawn.  ``epoch_s`` is a whole epoch in the
partitioning workloads and one small minibatch in the others; README lists what is left out.
"""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
from pyspark import SparkContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicegraph.functions import hashing
from slicegraph.operators import cost, execution, features, gat, graphs, layout, metrics, models, sampling, training
from slicegraph.operators import partitioners as P
from slicegraph.plans.shared import cleaned, discard, materialise
from slicegraph.queries import methods as M
from slicegraph.queries.registry import Registry
from slicegraph.sources.tables import table

R = Registry()
N = 4


def timed(fn: Callable[[], object]) -> tuple[object, float]:
    begun = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - begun


_measured: dict[tuple, list[tuple]] = {}


def once(spark, key: tuple, make: Callable[[], list[tuple]]) -> list[tuple]:
    """Rows that a session has measured already are read again by the queries that share them."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _measured:
        _measured[key] = make()
    return _measured[key]


def run_out(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def graph(spark, sf_dir, name: str):
    """(edges, features, dims) of a named graph, written once."""
    if name == "G1":
        edges, feats, f = graphs.co_purchase(spark, sf_dir), features.part_features(spark, sf_dir), 64
    elif name == "G2":
        edges, f = graphs.order_part(spark, sf_dir), 32
        feats = features.synthetic(P.nodes_of(edges), f)
    elif name == "G4":
        links = graphs.page_links(spark, sf_dir).select("src", (F.pmod(F.xxhash64("target"), F.lit(1 << 30)) + (1 << 20)).alias("dst"))
        edges, f = links.union(links.select("dst", "src")), 64
        feats = features.synthetic(P.nodes_of(edges), f)
    elif name == "G5":
        edges, feats, f = graphs.shared_rare_words(spark, sf_dir), features.text_features(spark, sf_dir), 128
    elif name == "G7":
        edges, f = graphs.skewed(spark, 2_000, 60_000).where("src != dst").distinct(), 64
        feats = features.synthetic(P.nodes_of(edges), f)
    else:
        raise ValueError(name)
    return materialise(edges, f"edges-{name}"), materialise(feats, f"feats-{name}"), f


def drawn(edges, feats, b: int, fanouts=(25, 10), full_hops: int = 0):
    """(blocks, seeds), written."""
    start = materialise(sampling.seeds(feats, b), "seeds")
    blocks = sampling.full_blocks(edges, start, full_hops) if full_hops else sampling.sampled_blocks(edges, start, fanouts)
    return [materialise(x, "block") for x in blocks], start


def shape_of(blocks, start, f: int, h: int, n: int = N, classes: int = 4) -> cost.Shape:
    rows = {r.layer: r for r in sampling.sizes(blocks, start).collect()}
    k = len(blocks)
    return cost.Shape(tuple(rows[i].n_nodes if i in rows else 0 for i in range(k + 1)), tuple(rows[i].n_edges if i in rows else 0 for i in range(1, k + 1)), f, h, n, classes)


def strategy_bytes(s: cost.Shape, strategy: str) -> int:
    return sum(b for a, _, _, b in cost.rows(s) if a == strategy)


def forward(kind: str, strategy: str, blocks, start, feats, f: int, h: int = 8, classes: int = 4, n: int = N, fetched: DataFrame | None = None) -> DataFrame:
    """``fetched`` are the pull baseline's features, if they have been moved (and timed) before."""
    k = len(blocks)
    if kind == "gat":
        if fetched is not None:
            feats = fetched.select("node", "x").dropDuplicates(["node"])
        nodes = execution.frontiers(blocks, start)
        sliced = layout.slice_features(feats, n if strategy == "hybrid" else 1, f)
        x = gat.form_b(blocks[0], nodes[0], sliced, gat.build(f, 2, 4, 0), n if strategy == "hybrid" else 1)
        for b, v in zip(blocks[1:], nodes[1:], strict=True):
            x = gat.upper(b, v, x, gat.build(8, 2, 4, 7, mean=True, act="none"))
        return x
    layers = models.build(kind, [f, *[h] * (k - 1), classes])
    if strategy == "pull":
        return execution.feature_pull(blocks, start, feats, layers, fetched=fetched)
    return execution.hybrid(blocks, start, layout.slice_features(feats, n, f), layers, n)


@R.query("with e as (select * from (values " + ", ".join(map(str, graphs.TOY_EDGES)) + f") t(src, dst)), h1 as (select dst, src from (select dst, src, row_number() over (partition by dst order by {hashing.priority_sql(42, 1, 'src', 'dst')}, src) as r from e where dst = 1) where r <= 2), v1 as (select 1 as node union select src from h1) select 2 as layer, cast(dst as bigint) as dst, cast(src as bigint) as src from h1 union all select 1, dst, src from (select dst, src, row_number() over (partition by dst order by {hashing.priority_sql(42, 2, 'src', 'dst')}, src) as r from e join v1 on dst = node) where r <= 2")
def toy_sample(spark, sf_dir):
    """Node 1, two hops, two neighbours each."""
    edges, _ = graphs.toy(spark)
    start = spark.createDataFrame([(0, 1)], "batch long, node long")
    blocks = sampling.sampled_blocks(edges, start, (2, 2))
    return blocks[1].select(F.lit(2).alias("layer"), "dst", "src").union(blocks[0].select(F.lit(1), "dst", "src"))


@R.query(f"with {M._COUNTS} select 'printed' as counts, 'pull' as strategy, 75335600::bigint as n_bytes union all select 'printed', 'hybrid', 4742976 union all select 'drawn', 'pull', v0 * 100 * 4 from c union all select 'drawn', 'hybrid', 3 * v1 * 16 * 4 from c")
def bytes_example(spark, sf_dir):
    """Features against partials for 100 features, hidden 16, four machines: from the printed counts and from a drawn sample."""
    printed = cost.Shape((188_339, 24_703, 1000), (0, 0), 100, 16, N)
    own = M.shape(spark, sf_dir, f=100, h=16)
    return spark.createDataFrame([(name, strategy, int(fn(s))) for name, s in (("printed", printed), ("drawn", own)) for strategy, fn in (("pull", cost.feature_pull), ("hybrid", cost.partial_pull))], "counts string, strategy string, n_bytes long")


def _schemes(edges):
    return {
        "hash": lambda: P.node_hash(edges, N), "min_edge_cut": lambda: P.min_edge_cut(edges, N, coarse=500, passes=1), "label_propagation": lambda: P.label_propagation(edges, N, 2),
        "vertex_cut": lambda: P.random_vertex_cut(edges, N), "grid": lambda: P.grid_cut(edges, 2, 2), "three_d": lambda: P.three_d(edges, N, 2).select("src", "dst", "part"),
    }


def placed_fetch(blocks, start, feats, places) -> tuple[DataFrame, DataFrame]:
    """(needed, fetched) of the pull baseline under a placement ``places(node, part)``, one or more parts a node.

    A batch runs in its seed's first part; what that part holds stays there, the rest is exchanged.  ``needed(batch, node, remote)``.
    """
    home = start.join(places, "node").groupBy("batch").agg(F.min("part").alias("home"))
    nodes = start.select("batch", "node")
    for block in reversed(blocks):
        nodes = sampling._grow(nodes, block)
    here = places.select("node", F.col("part").alias("home"), F.lit(True).alias("here")).distinct()
    needed = materialise(nodes.join(home, "batch").join(here, ["node", "home"], "left").select("batch", "home", "node", F.col("here").isNull().alias("remote")), "needed")
    moved = feats.join(needed.where("remote"), "node").select("batch", "home", "node", "x").repartition("home", "node").select("batch", "node", "x")
    return needed, feats.join(needed.where("not remote"), "node").select("batch", "node", "x").union(moved)


#: Vectors that the batches of one turn of an epoch may fetch, which bounds what lies on disk at once.
TURN_ROWS = 2_000_000
FANOUTS = (25, 10)


def epoch_turns(edges, feats, fanouts):
    """Blocks and seeds of a whole epoch, one-seed batches over all nodes of ``feats``, some batches at a time: written, and removed after their turn."""
    start = materialise(sampling.minibatches(feats.select("node"), 1), "seeds")
    kept = materialise(sampling.drawable(edges, fanouts), "drawable")
    n = start.count()
    per = max(1, TURN_ROWS // int(1 + sum(np.cumprod(fanouts))))
    for lo in range(0, n, per):
        own = materialise(start.where(F.col("batch").between(lo, min(lo + per, n) - 1)), "turn")
        blocks = [materialise(b, "block") for b in sampling.sampled_blocks(kept, own, fanouts)]
        yield blocks, own
        discard(own, *blocks)
    discard(start, kept)


def _partition_rows(edges, feats, f, name):
    """A row per scheme; ``epoch_s`` times the fetch and the pull forward pass of an epoch, a batch for every node, under that scheme's placement."""
    layers = models.build("sage", [f, 8, 4])
    e = edges.count()
    out, held = {}, {}
    for scheme, make in _schemes(edges).items():
        parts, seconds = P.timed(make)
        cut = "src" in parts.columns
        places = P.feature_replicas(parts) if cut else parts.select("node", "part")
        # What has no edge is in no scheme's graph; its batch runs where a hash puts it.
        alone = feats.select("node").join(places.select("node"), "node", "left_anti").select("node", hashing.owner(F.col("node"), N).alias("part"))
        held[scheme] = materialise(places.union(alone), "places")
        if cut:
            r = P.replication(parts).first()
            n_bytes = sum(x.structure_bytes + x.feature_bytes for x in P.memory(parts, f).collect())
            out[scheme] = seconds, n_bytes, None, r.n_replicas / r.n_nodes
        else:
            c = P.edge_cut(edges, parts).first()
            out[scheme] = seconds, e * 16 + parts.count() * f * 4, c.n_cut / c.n_edges, 1.0
        discard(parts)
    epoch_s, n_needed, n_remote = ({scheme: 0 for scheme in held} for _ in range(3))
    for blocks, start in epoch_turns(edges, feats, FANOUTS):
        for scheme, places in held.items():

            def turn(places=places):
                needed, fetched = placed_fetch(blocks, start, feats, places)  # noqa: B023
                with cleaned(feats.sparkSession):
                    run_out(execution.feature_pull(blocks, start, feats, layers, fetched=fetched))  # noqa: B023
                return needed

            needed, took = timed(turn)
            c = needed.agg(F.count("*").alias("n"), F.count_if("remote").alias("remote")).first()
            epoch_s[scheme], n_needed[scheme], n_remote[scheme] = epoch_s[scheme] + took, n_needed[scheme] + c.n, n_remote[scheme] + c.remote
            discard(needed)
    discard(*held.values())
    return [(name, s, seconds, n_bytes, float(epoch_s[s]), n_remote[s] / max(n_needed[s], 1), cut, replicas) for s, (seconds, n_bytes, cut, replicas) in out.items()]


_PARTITION_SCHEMA = "graph string, scheme string, seconds double, n_bytes long, epoch_s double, remote_share double, edge_cut double, replication double"


@R.query()
def partition_table(spark, sf_dir):
    """Partitioners: seconds, bytes, epoch, edge cut, replication."""
    return spark.createDataFrame(once(spark, ("partitions", sf_dir), lambda: _partition_rows(*graph(spark, sf_dir, "G1"), "G1")), _PARTITION_SCHEMA)


@R.query()
def part_seconds(spark, sf_dir):
    """Seconds that each scheme takes to place the graph."""
    return partition_table(spark, sf_dir).select("scheme", "seconds")


@R.query()
def part_epoch(spark, sf_dir):
    """Seconds of an epoch of the pull baseline's forward pass under each scheme, and the share of its features that is remote there."""
    return partition_table(spark, sf_dir).select("scheme", "epoch_s", "remote_share")


@R.query()
def partition_sweep(spark, sf_dir, names=("G4",)):
    rows = [r for name in names for r in _partition_rows(*graph(spark, sf_dir, name), name)]
    return spark.createDataFrame(rows, _PARTITION_SCHEMA)


def _compare(spark, sf_dir, names, kinds, full_hops=0, b=5):
    rows = []
    for name in names:
        edges, feats, f = graph(spark, sf_dir, name)
        (blocks, start), dag = timed(lambda e=edges, x=feats: drawn(e, x, b, full_hops=full_hops))
        s = shape_of(blocks, start, f, 8)
        for kind in kinds:
            whole = {}
            for strategy in ("pull", "hybrid"):
                # What is copied is written, so that compute starts from it and is not charged for it again.
                copied, copy = timed(lambda st=strategy, x=feats, bl=blocks, sd=start: materialise(execution.fetch(bl, sd, x) if st == "pull" else bl[0], "copied"))
                held, fetched = (blocks, copied) if strategy == "pull" else ([copied, *blocks[1:]], None)
                _, compute = timed(lambda k=kind, st=strategy, bl=held, sd=start, x=feats, d=f, got=fetched: run_out(forward(k, st, bl, sd, x, d, fetched=got)))
                whole[strategy] = dag + copy + compute
                rows.append((name, kind, strategy, whole[strategy], dag, copy, compute, strategy_bytes(s, strategy), whole["pull"] / whole[strategy]))
    return spark.createDataFrame(rows, "graph string, model string, strategy string, epoch_s double, dag_s double, copy_s double, compute_s double, n_bytes long, speed_up double")


@R.query()
def overall(spark, sf_dir, names=("G1",), kinds=("sgcn", "gcn", "sage", "gat")):
    """Models by graphs by strategy, sampled."""
    return _compare(spark, sf_dir, names, kinds)


@R.query()
def no_sampling(spark, sf_dir, names=("G4",), kinds=("sgcn", "gcn", "sage")):
    """Full neighbourhoods; attention and the largest graphs are left out as in the original."""
    return _compare(spark, sf_dir, names, kinds, full_hops=2)


@R.query()
def depth(spark, sf_dir, depths=(2, 3)):
    """Two and three layers (``depths`` takes any): bytes and remote share by hop."""
    edges, feats, f = graph(spark, sf_dir, "G1")
    owners = materialise(P.node_hash(edges, N), "owners")
    rows = []
    for k in depths:
        blocks, start = drawn(edges, feats, 1, (25, 10, 10, 5)[:k])
        s = shape_of(blocks, start, f, 8)
        remote = {r.hop: r.n_remote / r.n_nodes for r in P.remote_share(blocks, start, owners).collect()}
        for strategy in ("pull", "hybrid"):
            _, seconds = timed(lambda st=strategy, bl=blocks, sd=start: run_out(forward("sage", st, bl, sd, feats, f)))
            rows.append((k, strategy, seconds, strategy_bytes(s, strategy), s.nodes[0], [float(remote.get(h, 0.0)) for h in range(1, k + 1)]))
    return spark.createDataFrame(rows, "k int, strategy string, epoch_s double, n_bytes long, v0 long, remote_share array<double>")


@R.query(f"with {M._COUNTS}, f as (select unnest([16, 32, 64, 128, 256, 512]) as f) select cast(f as int) as f, 'pull' as strategy, v0 * f * 4 as n_bytes from c, f union all select cast(f as int), 'hybrid', 3 * v1 * {M.HIDDEN} * 4 * 2 from c, f")
def feature_width(spark, sf_dir):
    """Layer-1 bytes of features against partials and errors as the features widen."""
    s = M.shape(spark, sf_dir)
    rows = []
    for f in (16, 32, 64, 128, 256, 512):
        w = cost.Shape(s.nodes, s.edges, f, s.h, s.n)
        rows += [(f, "pull", int(cost.feature_pull(w))), (f, "hybrid", int(cost.partial_pull(w) + cost.error_push(w)))]
    return spark.createDataFrame(rows, "f int, strategy string, n_bytes long")


@R.query()
def feature_width_seconds(spark, sf_dir, widths=(16, 128)):
    edges, feats, _ = graph(spark, sf_dir, "G5")
    blocks, start = drawn(edges, feats, 10)
    rows = []
    for f in widths:
        x = materialise(features.resize_dims(feats, f), "resized")
        for strategy in ("pull", "hybrid"):
            rows.append((f, strategy, timed(lambda st=strategy, d=f, y=x: run_out(forward("sage", st, blocks, start, y, d)))[1]))
    return spark.createDataFrame(rows, "f int, strategy string, epoch_s double")


@R.query()
def copies(spark, sf_dir):
    """Copies of structure and features: bytes held and layer-1 bytes moved."""
    rows = []
    for name in ("G1", "G5"):
        edges, feats, f = graph(spark, sf_dir, name)
        blocks, start = drawn(edges, feats, 5)
        s, g_bytes, f_bytes = shape_of(blocks, start, f, 8), edges.count() * 16, feats.count() * f * 4
        for c_g, c_f in ((1, 1), (4, 4), (1, 4), (2, 2), (2, 1)):
            w = cost.Shape(s.nodes, s.edges, f, 8, N, 4, c_f, c_g)
            moved = cost.partial_pull(w) + cost.error_push(w) + cost.block_push(w) + cost.structure_pull(w)
            rows.append((name, c_g, c_f, int(cost.resident(g_bytes, f_bytes, c_g, c_f)), int(moved)))
    return spark.createDataFrame(rows, "graph string, copies_g int, copies_f int, held_bytes long, moved_bytes long")


def _pipelined(spark, sf_dir, n_batches: int, size: int, in_flight: int):
    """(seconds, trace, weights) of one epoch over ``n_batches`` minibatches of ``size`` seeds on the co-purchase graph."""
    edges, feats, f = graph(spark, sf_dir, "G1")
    sliced = layout.store_slices(feats, N, f)
    labels = feats.select("node", (F.col("node") % 4).cast("int").alias("y"))
    starts = materialise(sampling.minibatches(sampling.seeds(feats, size * n_batches).select("node"), size), "starts")

    def draw(i):
        start = starts.where(F.col("batch") == i)
        return sampling.sampled_blocks(edges, start, (10, 5)), start

    (weights, trace), seconds = timed(lambda: training.train_pipelined(sliced, feats, labels, models.build("sage", [f, 8, 4], seed=1), [lambda i=i: draw(i) for i in range(n_batches)], 4, n=N, in_flight=in_flight))
    return seconds, trace, weights


@R.query()
def pipeline_gain(spark, sf_dir, n_batches: int = 4, size: int = 5):
    """Training batch after batch and in the static order with three in flight: seconds, seeds a second, oldest weights read."""
    rows = []
    for k in (1, 3):
        seconds, trace, _ = _pipelined(spark, sf_dir, n_batches, size, k)
        rows.append((k, seconds, n_batches * size / seconds, max(done - read for _, read, done, _ in trace)))
    return spark.createDataFrame([(*r, rows[0][1] / r[1]) for r in rows], "in_flight int, epoch_s double, samples_per_s double, max_age int, gain double")


@R.query("select cast(b as int) as batch, cast(greatest(b - 2, 0) as int) as version, cast(b as int) as committed, cast(b - greatest(b - 2, 0) as int) as age from range(4) t(b)")
def pipeline_trained_delays(spark, sf_dir, n_batches: int = 4):
    """Weight versions that batches really read and the updates before their own, noted while training in the static order."""
    trace = _pipelined(spark, sf_dir, n_batches, 3, 3)[1]
    return spark.createDataFrame([(b, read, done, done - read) for b, read, done, _ in trace], "batch int, version int, committed int, age int")


@R.query()
def busy(spark, sf_dir):
    """Busy and blocked share per strategy, from the status store's stage metrics."""
    edges, feats, f = graph(spark, sf_dir, "G1")
    blocks, start = drawn(edges, feats, 5)
    cores, store, rows = spark.sparkContext.defaultParallelism, spark.sparkContext._jsc.sc().statusStore(), []
    for strategy in ("pull", "hybrid"):
        seen = {s.stageId() for s in _stages(store)}
        _, wall = timed(lambda st=strategy: run_out(forward("sage", st, blocks, start, feats, f)))
        new = [s for s in _stages(store) if s.stageId() not in seen]
        run = sum(s.executorRunTime() for s in new) / 1000
        wait = sum(s.shuffleFetchWaitTime() for s in new) / 1000
        rows.append((strategy, run / (cores * wall), wait / max(run, 1e-9), wall, sum(s.shuffleWriteBytes() for s in new)))
    return spark.createDataFrame(rows, "strategy string, busy double, blocked double, seconds double, shuffle_bytes long")


def _stages(store) -> list:
    gateway = SparkContext._gateway
    found = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    return [found.apply(i) for i in range(found.size())]


@R.query(f"with {M._COUNTS}, m as (select unnest([1, 2, 4]) as n) select cast(n as int) as n, 'hybrid' as strategy, cast(v1 * {M.DIMS} * {M.HIDDEN} / n as double) as work, cast((n - 1) * v1 / n * {M.HIDDEN * 4} as double) as received_bytes from c, m union all select cast(n as int), 'pull', cast(v1 * {M.DIMS} * {M.HIDDEN} / n as double), cast(v0 * {M.DIMS * 4} / n * (1 - 1 / n) as double) from c, m")
def strong_scaling(spark, sf_dir, machines=(1, 2, 4)):
    """Layer-1 work and received bytes of one machine as machines are added."""
    s = M.shape(spark, sf_dir)
    rows = []
    for n in machines:
        w = cost.Shape(s.nodes, s.edges, s.f, s.h, n)
        rows += [(n, "hybrid", cost.layer1_work(w), cost.fan_in(w) if n > 1 else 0.0), (n, "pull", s.nodes[1] * s.f * s.h / n, cost.feature_pull(w) / n * (1 - 1 / n))]
    return spark.createDataFrame(rows, "n int, strategy string, work double, received_bytes double")


def quality_task(spark, sf_dir, n_batches: int = 1):
    """Document quality on the shared-word graph: (edges, feats, dims, labels, training minibatches, test)."""
    edges, feats, f = graph(spark, sf_dir, "G5")
    tenth = F.pmod(F.xxhash64("node"), F.lit(10))
    labels = materialise(table(spark, sf_dir, "labels").select(F.col("doc_id").alias("node"), F.col("quality").alias("y")).withColumn("split", features.split(tenth)), "labels")

    def pair(which, share=None):
        nodes = labels.where(F.col("split") == which).select(F.lit(0).cast("long").alias("batch"), "node")
        start = materialise(nodes if share is None else nodes.where(F.pmod(F.xxhash64("node", F.lit(7)), F.lit(n_batches)) == share), "start")
        return [materialise(b, "block") for b in sampling.sampled_blocks(edges, start, (5, 5))], start

    return edges, feats, f, labels, [pair("train", i) for i in range(n_batches)], pair("test")


@R.query()
def accuracy_curve(spark, sf_dir, epochs: int = 2):
    """Held-out accuracy per epoch of both strategies: equal, as they compute the same."""

    def measure():
        edges, feats, f, labels, train, test = quality_task(spark, sf_dir)
        return [r for strategy in ("hybrid", "pull") for r in training.train(edges, feats, labels, models.build("sage", [f, 8, 2], seed=1), train, f, 2, strategy, N, epochs, 1.0, 0, test=test)[1]]

    return spark.createDataFrame(once(spark, ("accuracy", sf_dir, epochs), measure), "strategy string, epoch int, accuracy double, loss double, seconds double")


@R.query()
def time_to_accuracy(spark, sf_dir, epochs: int = 2, target: float = 0.5):
    """First epoch and seconds at which each strategy's held-out accuracy is at ``target``."""
    return metrics.reached(accuracy_curve(spark, sf_dir, epochs), "strategy", target)


@R.query()
def delay_ablation(spark, sf_dir, epochs: int = 2, n_batches: int = 3):
    """No delay, three updates, unbounded: ``n_batches`` updates an epoch, so that a delay of three is past its warm-up in the second."""

    def measure():
        edges, feats, f, labels, train, test = quality_task(spark, sf_dir, n_batches)
        # All delays start from the same weights, and some updates read the same ones: terms are written once, equal gradients computed once.
        layers, rows, known = models.build("sage", [f, 8, 2], seed=1), [], {}
        ready = training.prepared(edges, feats, layers, train, f, N, test)
        for d in (0, 3, None):
            _, curve = training.train(edges, feats, labels, layers, train, f, 2, "hybrid", N, epochs, 0.5, d, test=test, ready=ready, known=known)
            rows += [(-1 if d is None else d, e, a, lo, s) for _, e, a, lo, s in curve]
        return rows

    return spark.createDataFrame(once(spark, ("delays", sf_dir, epochs, n_batches), measure), "delay int, epoch int, accuracy double, loss double, seconds double")


@R.query()
def epochs_under_delay(spark, sf_dir, epochs: int = 2, target: float = 0.5):
    """Epochs and seconds to the same held-out accuracy under each delay."""
    return metrics.reached(delay_ablation(spark, sf_dir, epochs), "delay", target)


@R.query()
def full_batch(spark, sf_dir):
    """Two-layer GCN on the whole graph: slices against whole features."""
    rows = []
    for name in ("G5",):
        edges, feats, f = graph(spark, sf_dir, name)
        layers = models.build("gcn", [f, 8, 4])
        v, e = feats.count(), edges.count()
        s = cost.Shape((v, v, v), (e, e), f, 8, N, 4)
        for strategy, key in (("pull", "full_batch"), ("hybrid", "hybrid")):
            rows.append((name, strategy, timed(lambda st=strategy, x=edges, y=feats, la=layers, d=f: run_out(execution.full_graph(x, y, la, N, d, st)))[1], strategy_bytes(s, key)))
    return spark.createDataFrame(rows, "graph string, strategy string, epoch_s double, n_bytes long")


@R.query(f"with {M._COUNTS}, h as (select unnest([8, 16, 32, 64, 128, 256]) as h) select cast(h as int) as h, v0 * 100 * 4 as pull_bytes, 3 * v1 * h * 4 * 2 as hybrid_bytes, case when 3 * v1 * h * 4 * 2 < v0 * 100 * 4 then 'hybrid' else 'pull' end as advised from c, h")
def hidden_width(spark, sf_dir):
    """The cross-over as the hidden width nears the features' (100)."""
    s = M.shape(spark, sf_dir, f=100)
    out = []
    for h in (8, 16, 32, 64, 128, 256):
        w = cost.Shape(s.nodes, s.edges, 100, h, N)
        out.append((h, int(cost.feature_pull(w)), int(cost.partial_pull(w) + cost.error_push(w)), cost.choose(w)))
    return spark.createDataFrame(out, "h int, pull_bytes long, hybrid_bytes long, advised string")


@R.query()
def blocked_share(spark, sf_dir):
    return busy(spark, sf_dir).select("strategy", "blocked", "seconds")


def _depth_sql(depths: tuple[int, ...], fanouts: tuple[int, ...]) -> str:
    hops = ", ".join(f"{M._hop(f'hop{h}', h, f, f'v{h - 1}')}, v{h} as materialized (select node from v{h - 1} union select src from hop{h})" for h, f in enumerate(fanouts, 1))
    seeds = f"v0 as materialized (select p_partkey as node from part order by {hashing.priority_sql(42, 0, 'p_partkey')}, p_partkey limit 2)"
    rows = " union all ".join(f"select cast({k} as int) as k, 'pull' as strategy, (select count(*) from v{k}) * {M.DIMS * 4} as n_bytes union all select {k}, 'hybrid', (select count(*) from v{k - 1}) * {(N - 1) * M.HIDDEN * 4}" for k in depths)
    return f"with {M.EDGES.replace(' as (', ' as materialized (', 1)}, {seeds}, {hops} {rows}"


DEPTHS, DEPTH_FANOUTS = (2, 3, 4), (10, 5, 5, 3)


@R.query(_depth_sql(DEPTHS, DEPTH_FANOUTS))
def depth_bytes(spark, sf_dir):
    """Features moved grow with depth; the merge follows layer 1 alone."""
    rows = []
    for k in DEPTHS:
        s = M.shape(spark, sf_dir, b=2, fanouts=DEPTH_FANOUTS[:k])
        rows += [(k, "pull", int(cost.feature_pull(s))), (k, "hybrid", int(cost.partial_pull(s)))]
    return spark.createDataFrame(rows, "k int, strategy string, n_bytes long")


@R.query()
def link_prediction_task(spark, sf_dir):
    """Customer-part edges held out, embeddings by one mean step, AUC against drawn non-edges."""
    pairs = graphs.customer_part(spark, sf_dir)
    shift = 1 << 24
    edges = materialise(pairs.select((F.col("src") + shift).alias("src"), "dst"), "pairs")
    held = F.pmod(F.xxhash64("src", "dst"), F.lit(10)) == 0
    known = edges.where(~held)
    nodes = P.nodes_of(edges)
    feats = materialise(features.synthetic(nodes, 16), "x")
    both = known.union(known.select("dst", "src"))
    z = materialise(execution.full_graph(both, feats, [models.Layer("gcn", np.eye(16), act="none")], 2, 16), "z")
    parts = nodes.where(F.col("node") < shift)
    scores = training.link_prediction(z.select("node", "x"), edges.where(held), training.negatives(edges.where(held), parts, 1).select("src", "dst"))
    return metrics.auc(scores)


@R.query()
def structure_resident(spark, sf_dir):
    """Two hops with the structure on every machine or partitioned."""
    edges, feats, _ = graph(spark, sf_dir, "G1")
    start = materialise(sampling.seeds(feats, 10), "seeds")
    rows = []
    for mode, e in (("replicated", layout.replicate_structure(edges)), ("partitioned", edges.hint("shuffle_hash"))):
        _, seconds = timed(lambda e=e: [run_out(b) for b in sampling.sampled_blocks(e, start, (25, 10))])
        rows.append((mode, edges.count() * 16 * (N if mode == "replicated" else 1), seconds))
    return spark.createDataFrame(rows, "mode string, structure_bytes long, dag_s double")


def _layout_sql() -> str:
    edges = "e as (select cast(src as bigint) as src, cast(dst as bigint) as dst from (values " + ", ".join(map(str, graphs.TOY_EDGES)) + ") t(src, dst)), v as (select src as node from e union select dst from e)"
    mixed = "(src % 1000003) * 31 + (dst % 1000003) * 17"
    cuts = {"vertex_cut": hashing.owner_sql(mixed, N), "grid": f"{hashing.owner_sql('src', 2)} * 2 + {hashing.owner_sql('dst + 7', 2)}", "three_d": f"layer * 2 + {hashing.owner_sql(mixed, 2)}"}
    made = ", ".join(f"{name} as (select src, dst, cast({part} as int) as part from e{', range(2) r(layer)' if name == 'three_d' else ''})" for name, part in cuts.items())
    rows = [f"select 'sliced' as scheme, {hashing.owner_sql('dst', N)} as machine, 'edge' as what, count(*) as n from e group by 2", f"select 'sliced', cast(s as int), 'slice', count(*) from v, range({N}) r(s) group by s", f"select 'hash', {hashing.owner_sql('node', N)}, 'node', count(*) from v group by 2"]
    for name in cuts:
        rows += [f"select '{name}', part, 'edge', count(*) from {name} group by part", f"select '{name}', part, 'node', count(*) from (select src as node, part from {name} union select dst, part from {name}) group by part"]
    return f"with {edges}, {made} " + " union all ".join(rows)


@R.query(_layout_sql())
def layout_compare(spark, sf_dir):
    """The toy graph on four machines under each scheme: rows of nodes, edges and slices held."""
    edges, feats = graphs.toy(spark)
    out = layout.place_edges_1d(edges, N).groupBy("owner").count().select(F.lit("sliced").alias("scheme"), F.col("owner").alias("machine"), F.lit("edge").alias("what"), F.col("count").alias("n"))
    out = out.union(layout.slice_features(feats, N, 4).groupBy("slice").count().select(F.lit("sliced"), "slice", F.lit("slice"), "count"))
    for name, parts in (("vertex_cut", P.random_vertex_cut(edges, N)), ("grid", P.grid_cut(edges, 2, 2)), ("three_d", P.three_d(edges, N, 2).select("src", "dst", "part"))):
        out = out.union(parts.groupBy("part").count().select(F.lit(name), "part", F.lit("edge"), "count"))
        out = out.union(P.feature_replicas(parts).groupBy("part").count().select(F.lit(name), "part", F.lit("node"), "count"))
    return out.union(P.node_hash(edges, N).groupBy("part").count().select(F.lit("hash"), "part", F.lit("node"), "count"))


@R.query()
def execution_trace(spark, sf_dir):
    """Samples of the first four nations in the graph of their trade: rows that each step makes under both strategies."""
    edges = materialise(graphs.trade(spark, sf_dir).where("src != dst"), "trade")
    nations = table(spark, sf_dir, "nation", ["n_nationkey"]).select(F.col("n_nationkey").cast("long").alias("node"))
    feats = features.synthetic(nations, 4)
    start = spark.createDataFrame([(i, r.node) for i, r in enumerate(nations.orderBy("node").limit(4).collect())], "batch long, node long")
    blocks = sampling.full_blocks(edges, start, 2)
    layers = models.build("sage", [4, 2, 2])
    rows = execution.all_terms(blocks, start, layers)
    sliced = layout.slice_features(feats, N, 4)
    per = execution.slice_partials(rows[0], sliced, layers[0], N)
    count = lambda df, strategy, step, what: df.groupBy("batch").count().select(F.lit(strategy).alias("strategy"), F.lit(step).alias("step"), F.col("batch").alias("machine"), F.lit(what).alias("what"), F.col("count").alias("n_rows"))
    out = count(blocks[0], "hybrid", 1, "block pushed").union(count(per, "hybrid", 2, "partials")).union(count(execution.merge(per, 2), "hybrid", 3, "merged"))
    out = out.union(count(execution.hybrid(blocks, start, sliced, layers, N), "hybrid", 5, "embeddings"))
    return out.union(count(execution.fetch(blocks, start, feats), "pull", 1, "features fetched")).union(count(execution.feature_pull(blocks, start, feats, layers), "pull", 2, "embeddings"))
