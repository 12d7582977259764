"""Worked examples, equalities between strategies, gradients, cost formulas, schedule, plans."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from slicegraph.operators import cost, execution, features, gat, graphs, layout, models, program, schedule, training
from slicegraph.operators import partitioners as P
from slicegraph.operators import sampling
from slicegraph.queries import methods as M


def toy_layer(act="relu"):
    own = np.array([[1, -1], [0, 1], [1, -1], [0, 2]]) / 4
    nbr = np.array([[-1, 1], [1, 0], [-1, 1], [-4, -6]]) / 4
    return models.Layer("sage", nbr, own, act=act)


def vectors(df):
    return {r.node: list(r.x) for r in df.collect()}


def toy_run(spark, layers, n=2, strategy="hybrid", extra=(), nodes=None):
    edges, feats = graphs.toy(spark)
    if extra:
        edges = edges.union(spark.createDataFrame(list(extra), "src long, dst long"))
    blocks, start = execution.full_blocks(edges, feats, len(layers))
    if strategy == "pull":
        return vectors(execution.feature_pull(blocks, start, feats, layers))
    if strategy == "all_layers":
        return vectors(execution.model_parallel(blocks, start, layout.slice_features(feats, n, 4), layers, n))
    return vectors(execution.hybrid(blocks, start, layout.slice_features(feats, n, 4), layers, n, backend="arrow" if strategy == "arrow" else "expr"))


FIRST = {1: [0, 0], 2: [0, 0.625], 3: [0, 0.375], 4: [0, 0], 5: [0.75, 0], 6: [0.75, 0], 7: [0, 0]}


@pytest.mark.parametrize("n", [1, 2, 3, 4])
def test_toy_first_layer_is_the_same_for_any_number_of_slices(spark, n):
    got = toy_run(spark, [toy_layer()], n)
    assert got.keys() == FIRST.keys()
    assert all(np.allclose(got[v], FIRST[v]) for v in FIRST)


@pytest.mark.parametrize("strategy", ["hybrid", "pull", "all_layers", "arrow"])
def test_toy_second_layer_under_every_strategy(spark, strategy):
    second = models.Layer("sage", np.array([[0, 0.5], [1, 0]]), np.eye(2), act="none")
    got = toy_run(spark, [toy_layer(), second], 2, strategy)
    want = {1: (1 / 3, 0), 2: (0, 1), 3: (0, 0.5625), 4: (0, 0.1875), 5: (1.375, 0), 6: (1.125, 0), 7: (0, 0)}
    assert all(np.allclose(got[v], want[v]) for v in want)


def test_non_linearity_before_the_merge_is_wrong(spark):
    edges, feats = graphs.toy(spark)
    blocks, start = execution.full_blocks(edges, feats, 1)
    rows = execution.all_terms(blocks, start, [toy_layer()])
    sliced = layout.slice_features(feats, 2, 4)
    early = None
    for s, (lo, w) in enumerate(layout.widths(4, 2)):
        part = execution.merge(execution.weighted(sliced.where(F.col("slice") == s).join(rows[0], F.col("node") == F.col("src")), toy_layer(), lo, w), 2)
        part = part.select("batch", "dst", *[F.greatest(f"z{h}", F.lit(0.0)).alias(f"z{h}") for h in range(2)])
        early = part if early is None else early.union(part)
    got = vectors(models.finish(execution.merge(early, 2), toy_layer()))
    assert np.allclose(got[2], [0, 1.875]) and not np.allclose(got[2], FIRST[2])


def test_isolated_node_keeps_its_self_term(spark):
    edges, feats = graphs.toy(spark)
    feats = feats.union(spark.createDataFrame([(8, [8.0, 4.0, 2.0, 1.0])], "node long, x array<double>"))
    blocks, start = execution.full_blocks(edges, feats, 1)
    got = vectors(execution.hybrid(blocks, start, layout.slice_features(feats, 2, 4), [toy_layer()], 2))
    assert np.allclose(got[8], np.maximum(np.array([8, 4, 2, 1]) @ toy_layer().own, 0))


def test_empty_batch(spark):
    edges, feats = graphs.toy(spark)
    start = spark.createDataFrame([], "batch long, node long")
    blocks = sampling.sampled_blocks(edges, start, (2, 2))
    layers = models.build("sage", [4, 2, 2])
    assert execution.hybrid(blocks, start, layout.slice_features(feats, 2, 4), layers, 2).count() == 0


def test_attention_forms_agree(spark):
    edges, feats = graphs.toy(spark)
    blocks, start = execution.full_blocks(edges, feats, 1)
    sliced, layer = layout.slice_features(feats, 2, 4), gat.build(4, 2, 3, 1)
    a, b = vectors(gat.form_a(blocks[0], start, sliced, layer, 2)), vectors(gat.form_b(blocks[0], start, sliced, layer, 2))
    assert all(np.allclose(a[v], b[v]) for v in a)


def test_attention_gradients_by_finite_differences(spark):
    edges, feats = graphs.toy(spark)
    blocks, start = execution.full_blocks(edges, feats, 1)
    sliced, layer = layout.slice_features(feats, 2, 4), gat.build(4, 2, 3, 1)
    x = {r.node: np.array(r.x) for r in feats.collect()}
    pairs = sorted({(d, s) for s, d in graphs.TOY_EDGES} | {(v, v) for v in x})
    near = vectors(gat.form_a(blocks[0], start, sliced, layer, 2))
    assert all(np.allclose(near[v], gat.dense(pairs, x, layer)[v]) for v in x)
    rng = np.random.default_rng(0)
    pull = {v: rng.normal(size=6) for v in x}
    g = spark.createDataFrame([(0, v, [float(c) for c in p]) for v, p in pull.items()], "batch long, node long, g array<double>")
    got = gat.backward(blocks[0], start, sliced, layer, 2, g)
    loss = lambda la: sum(pull[v] @ q for v, q in gat.dense(pairs, x, la).items())
    for k, name in enumerate(("weights", "a", "b")):
        base = getattr(layer, name)
        for at in [tuple(rng.integers(0, d) for d in base.shape) for _ in range(6)]:
            moved = base.astype(float).copy()
            moved[at] += 1e-6
            parts = {"weights": layer.weights, "a": layer.a, "b": layer.b} | {name: moved}
            assert abs((loss(gat.GatLayer(**parts)) - loss(layer)) / 1e-6 - got[k][at]) < 1e-3


@pytest.mark.parametrize("kind", ["sage", "gcn"])
def test_gradients_match_the_dense_answer_and_finite_differences(spark, kind):
    edges, feats = graphs.toy(spark)
    blocks, start = execution.full_blocks(edges, feats, 2)
    layers = models.build(kind, [4, 3, 2], seed=5)
    rows = execution.all_terms(blocks, start, layers)
    labels = feats.select("node", (F.col("node") % 2).cast("int").alias("y"))
    x = {r.node: np.array(r.x) for r in feats.collect()}
    terms = [[(r.dst, r.src, r.a, r.b) for r in t.collect()] for t in rows]
    y = {v: v % 2 for v in x}
    _, want = training.dense(terms, x, layers, sorted(x), y)
    for strategy in ("hybrid", "pull"):
        sliced = layout.slice_features(feats, 2, 4)
        kept = training.forward_kept(strategy, rows, sliced, feats, layers, 2, training.materialise)
        delta = training.node_classification(kept[-1], labels, 2).select("batch", "node", F.col("delta").alias("g"))
        got = training.backward(strategy, rows, kept, sliced, feats, layers, 2, delta)
        assert all(np.allclose(g[k], w[k]) for g, w in zip(got, want, strict=True) for k in w)

    def loss(ws):
        z, _ = training.dense(terms, x, ws, sorted(x))
        return np.mean([np.log(np.exp(z[v]).sum()) - z[v][y[v]] for v in z])

    for i in range(2):
        w = layers[i].nbr.copy()
        step = np.zeros_like(w)
        step[0, 1] = 1e-6
        moved = [models.Layer(la.kind, w + step if j == i else la.nbr, la.own, act=la.act) for j, la in enumerate(layers)]
        assert abs((loss(moved) - loss(layers)) / 1e-6 - want[i]["nbr"][0, 1]) < 1e-4


def test_features_do_not_move_before_the_partial_aggregate(spark, sf):
    from slicegraph.queries import methods

    edges, start, blocks = methods.sample(spark, sf)
    rows = training.materialise(execution.all_terms(blocks, start, models.build("sage", [64, 8, 4]))[0], "terms")
    from slicegraph.operators import features

    sliced = training.materialise(layout.slice_features(features.part_features(spark, sf), 4, 64), "sliced")
    df = execution.merge(execution.slice_partials(execution.ship(rows), sliced, models.build("sage", [64, 8, 4])[0], 4), 8)
    plan = df._jdf.queryExecution().sparkPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan
    executed = df._jdf.queryExecution().executedPlan().toString()
    assert executed.count("Exchange hashpartitioning") == 1


def test_byte_example():
    s = cost.Shape((188_339, 24_703, 1000), (0, 0), 100, 16, 4)
    assert cost.feature_pull(s) == 75_335_600 and cost.partial_pull(s) == 4_742_976
    assert int(cost.break_even(s, backward=False)) == 254 and int(cost.break_even(s)) == 127
    assert cost.choose(s) == "hybrid" and cost.choose(cost.Shape(s.nodes, s.edges, 100, 200, 4)) == "pull"
    wide = cost.Shape(s.nodes, s.edges, 200, 16, 4)
    assert cost.feature_pull(wide) == 2 * cost.feature_pull(s) and cost.partial_pull(wide) == cost.partial_pull(s)


def test_delayed_sgd_by_hand():
    assert training.delayed_sgd(lambda w: w, 1.0, 0.25, 3, 7) == [1, 0.75, 0.5, 0.25, 0, -3 / 16, -5 / 16, -3 / 8]
    assert training.delayed_sgd(lambda w: w, 1.0, 0.5, 0, 2) == [1, 0.5, 0.25]


def test_schedule_order_and_gain(spark):
    order = schedule.static_order(6)
    at = {(b, p): s for s, b, p in order}
    for b in range(6):
        assert at[b, "M_FWD"] < at[b, "D_FWD"] < at[b, "D_BWD"] < at[b, "M_BWD"]
    between = [p for s, b, p in order if at[2, "M_FWD"] < s < at[2, "D_FWD"]]
    assert sorted(between) == ["D_BWD", "D_FWD", "M_BWD", "M_FWD"]
    took = {"M_FWD": (1.0, 1.0), "D_FWD": (1.0, 0.0), "D_BWD": (1.0, 1.0), "M_BWD": (1.0, 0.0)}
    assert schedule.simulate(took, 6, 1) == 36.0 and 24 <= schedule.simulate(took, 6, 3) < 36
    assert max(r.age for r in schedule.delays(schedule.static_schedule(spark, 8)).collect()) == 3


def test_threads_return_in_batch_order(spark):
    def batch(i):
        return lambda phase, state: (i, spark.range(i + 1).count()) if phase == "M_FWD" else state

    assert schedule.run(spark, [batch(i) for i in range(4)], 3) == [(i, i + 1) for i in range(4)]


def test_replica_plan_never_exceeds_memory():
    for mem in (30, 60, 120):
        g, f = cost.plan_copies(4, mem, 40, 50)
        assert 40 * g + 50 * f <= 4 * mem
    with pytest.raises(MemoryError):
        cost.plan_copies(4, 10, 100, 100)


def test_partitioners(spark, sf):
    edges = training.materialise(graphs.co_purchase(spark, sf), "edges")
    hashed, cut = P.node_hash(edges, 4), training.materialise(P.min_edge_cut(edges, 4, coarse=50, passes=1), "cut")
    assert cut.count() == hashed.count()
    sizes = [r["count"] for r in cut.groupBy("part").count().collect()]
    assert max(sizes) <= 1.06 * sum(sizes) / 4 + 1
    share = lambda o: (lambda r: r.n_cut / r.n_edges)(P.edge_cut(edges, o).first())
    assert share(cut) <= share(hashed)
    grid = P.feature_replicas(P.grid_cut(edges, 2, 2)).groupBy("node").count()
    assert grid.agg(F.max("count")).first()[0] <= 3


def test_program_rejects_a_second_mixing_step():
    w = np.eye(2)
    program.Layer("mean", [program.elementwise("scale", lambda x: [c * 2 for c in x]), program.linear(w, w)])
    with pytest.raises(ValueError):
        program.Layer("mean", [program.linear(w, w), program.linear(w, w)])


def test_program_steps_give_the_models_layer(spark):
    edges, feats = graphs.toy(spark)
    blocks, start = execution.full_blocks(edges, feats, 2)
    first, second = toy_layer(), models.Layer("sage", np.array([[0, 0.5], [1, 0]]), np.eye(2), act="none")
    layers = [program.Layer("mean", [program.linear(x.own, x.nbr)], finish=x.act) for x in (first, second)]
    got = vectors(program.Program(layers).embed(blocks, start, layout.slice_features(feats, 2, 4), 2))
    want = toy_run(spark, [first, second])
    assert all(np.allclose(got[v], want[v]) for v in want)
    assert {a for a, *_ in program.Program(layers).explain_cost(cost.Shape((7, 7, 7), (12, 12), 4, 2, 2))} >= {"hybrid", "pull"}


def test_program_with_a_message_of_its_own(spark):
    """Messages that scale a source's vector by the edge's weight, summed."""
    edges = spark.createDataFrame([(0, 1, 2, 3.0), (0, 1, 3, 0.5)], "batch long, dst long, src long, w double")
    feats = spark.createDataFrame([(0, 1, [1.0, 1.0]), (0, 2, [1.0, 2.0]), (0, 3, [4.0, 0.0])], "batch long, node long, x array<double>")
    sent = program.emit(edges, feats, lambda x, own, edge: [c * edge["w"] for c in x], 2)
    assert {r.dst: [r.m0, r.m1] for r in program.fold(sent, "sum", 2).collect()} == {1: [5.0, 6.0]}


def test_weight_log_and_stash(spark, tmp_path):
    layers = models.build("sage", [4, 3, 2], seed=1)
    path = f"file://{tmp_path}/weights"
    training.save_weights(spark, layers, path, 7)
    assert all(np.allclose(a.nbr, b.nbr) for a, b in zip(layers, training.load_weights(spark, layers, path, 7), strict=True))
    stash = training.Stash(layers, 3)
    zero = [{"nbr": np.ones_like(x.nbr), "own": np.ones_like(x.own)} for x in layers]
    for _ in range(5):
        stash.commit(zero, 1.0)
    assert len(stash.versions) == 4 and np.allclose(stash.read()[0].nbr, layers[0].nbr - 2)


def test_graph_queries_take_the_whole_graph(spark, sf):
    run = lambda name: M.R.queries[name](spark, sf).collect()
    edges = {(r.src, r.dst) for r in run("graph_co_purchase")}
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
    want, label = {}, {}
    for a in near:
        n = sum(1 for b in near[a] if b > a for c in near[a] & near[b] if c > b)
        if n:
            want[a] = n
    assert {r.a: r.n_triangles for r in run("graph_triangles_whole")} == want
    for a in sorted(near):
        todo = [a]
        while todo:
            v = todo.pop()
            if v not in label:
                label[v] = a
                todo += near[v]
    assert {r.node: r.component for r in run("graph_components")} == label
    scored = run("link_prediction")
    assert {(r.src, r.dst) for r in scored if r.y == 1} == edges
    assert not {(r.src, r.dst) for r in scored if r.y == 0} & edges
    x, brand = {r.node: r.x for r in features.part_features(spark, sf).collect()}, {}
    for r in spark.read.parquet(f"{sf}/part.parquet").select("p_partkey", "p_brand").collect():
        brand.setdefault(r.p_brand, []).append(x[r.p_partkey])
    for r in run("graph_readout_whole"):
        assert np.allclose(r[1:], np.mean(brand[r.grp], axis=0)) and len(r) == 1 + M.DIMS


def test_a_block_too_large_to_ship_moves_and_features_stay(spark):
    edges, feats = graphs.toy(spark)
    blocks, start = execution.full_blocks(edges, feats, 1)
    rows = training.materialise(execution.all_terms(blocks, start, [toy_layer()])[0], "terms")
    sliced = layout.bucketed_slices(feats, 2, 4)
    plain = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        part = execution.slice_partials(execution.ship(rows, 0), sliced, toy_layer(), 2, "expr")
        plan = part._jdf.queryExecution().executedPlan().toString()
        # One exchange a slice, of the block alone: its columns, no features.
        moved = [line for line in plan.splitlines() if "Exchange hashpartitioning" in line]
        assert "BroadcastHashJoin" not in plan and len(moved) == 2 and all("(src#" in line for line in moved)
        got = vectors(models.finish(execution.merge(part, 2), toy_layer()))
        whole = vectors(execution.full_graph(edges, feats, [toy_layer()], 2, 4, most=0))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", plain)
    assert all(np.allclose(got[v], FIRST[v]) and np.allclose(whole[v], FIRST[v]) for v in FIRST)


@pytest.mark.parametrize("in_flight, delay", [(1, 0), (3, 2)])
def test_pipelined_training_equals_sequential_training_with_the_same_delay(spark, in_flight, delay):
    edges, feats = graphs.toy(spark)
    labels = feats.select("node", (F.col("node") % 2).cast("int").alias("y"))
    layers, batches = models.build("sage", [4, 3, 2], seed=5), []
    for lo in (1, 3, 5, 6):
        start = feats.where(F.col("node").between(lo, lo + 1)).select(F.lit(0).cast("long").alias("batch"), "node")
        batches.append((sampling.full_blocks(edges, start, 2), start))
    want, _ = training.train(edges, feats, labels, layers, batches, 4, 2, n=2, epochs=1, rate=0.5, delay=delay)
    got, trace = training.train_pipelined(layout.store_slices(feats, 2, 4), feats, labels, layers, [lambda b=b: b for b in batches], 2, n=2, in_flight=in_flight)
    assert all(np.allclose(a.nbr, b.nbr) and np.allclose(a.own, b.own) for a, b in zip(got, want, strict=True))
    assert [(b, read, done) for b, read, done, _ in trace] == [(i, max(0, i - delay), i) for i in range(4)]
    seen = {r.batch: (r.version, r.committed) for r in schedule.observed_delays(schedule.static_schedule(spark, 4, in_flight)).collect()}
    assert seen == {b: (read, done) for b, read, done, _ in trace}


def test_first_epoch_at_a_target(spark):
    curve = spark.createDataFrame([("a", 1, 0.4, 1.0), ("a", 2, 0.7, 2.0), ("a", 3, 0.6, 3.0), ("b", 1, 0.2, 1.0)], "strategy string, epoch int, accuracy double, seconds double")
    from slicegraph.operators import metrics

    assert {tuple(r) for r in metrics.reached(curve, "strategy", 0.6).collect()} == {("a", 2, 2.0), ("b", None, None)}


def test_draws_with_replacement_come_from_the_neighbours(spark):
    edges, feats = graphs.toy(spark)
    start = feats.select(F.lit(0).cast("long").alias("batch"), "node")
    got = sampling.sampled_with_replacement(edges, start, 4).collect()
    assert {(r.src, r.dst) for r in got} <= set(graphs.TOY_EDGES)
    assert sorted(r.dst for r in got) == sorted(d for d in {d for _, d in graphs.TOY_EDGES} for _ in range(4))


def test_rank_sums_over_many_ranges(spark):
    from slicegraph.operators import metrics

    rows = [(i * 7919 % 3 % 2, float(i * 104_729 % 97)) for i in range(400)]
    want = np.mean([(a > b) + (a == b) / 2 for y, a in rows if y for z, b in rows if not z])
    for ranges in (2, 16):
        assert abs(metrics.auc(spark.createDataFrame(rows, "y int, score double"), ranges).first().auc - want) < 1e-12


def test_collapsed_propagation_makes_only_what_the_seeds_need(spark):
    """Nodes away from the seeds add nothing, whole-graph degrees still weigh, and a node without edges keeps its self term."""
    pairs = [(0, 1), (1, 2), (2, 3), (3, 4), (1, 4)] + [(v, v + 1) for v in range(10, 400)]
    edges = spark.createDataFrame([e for a, b in pairs for e in ((a, b), (b, a))], "src long, dst long")
    x = {v: [float((v * k) % 5) for k in range(1, 5)] for v in [*range(5), *range(10, 401), 999]}
    feats = spark.createDataFrame([(v, c) for v, c in x.items()], "node long, x array<double>")
    start = spark.createDataFrame([(0, 0), (0, 999)], "batch long, node long")
    near = {v: {v} for v in x}
    for a, b in pairs:
        near[a].add(b)
        near[b].add(a)
    step = lambda h: {v: sum(np.array(h[u]) / np.sqrt(len(near[u]) * len(near[v])) for u in near[v]) for v in near}
    w = models.dyadic_weights(4, 3, 1)
    want = {v: c @ w for v, c in step(step(x)).items()}
    df = execution.collapsed(edges, feats, start, w, 2, 2)
    got = vectors(df)
    assert set(got) == {0, 999} and all(np.allclose(got[v], want[v]) for v in got)
    read = [f for f in df.inputFiles() if "/terms-" in f]
    assert spark.read.parquet(*read).count() < 40  # of 1583 in the whole graph for a propagation


@pytest.mark.parametrize("kind", ["gcn", "sage"])
def test_a_whole_graph_too_large_to_ship_joins_its_edges_once_a_layer(spark, kind):
    edges, feats = graphs.toy(spark)
    layers = models.build(kind, [4, 3, 2], seed=5)
    blocks, start = execution.full_blocks(edges, feats, 2)
    x = {r.node: np.array(r.x) for r in feats.collect()}
    want, _ = training.dense([[(r.dst, r.src, r.a, r.b) for r in t.collect()] for t in execution.all_terms(blocks, start, layers)], x, layers, sorted(x))
    seen = []
    plain, execution.materialise = execution.materialise, lambda df, tag: (seen.append((tag, df.columns)), plain(df, tag))[1]
    try:
        got = vectors(execution.full_graph(edges, feats, layers, 2, 4, most=0))
    finally:
        execution.materialise = plain
    assert set(got) == set(want) and all(np.allclose(got[v], want[v]) for v in want)
    # What meets the edges is products of the layer's width.
    assert [len([c for c in cols if c[0] == "q"]) for tag, cols in seen if tag == "products"] == [3, 2]


def test_link_prediction_moves_edges_once_and_no_vectors(spark, sf):
    """No exchange carries a vector, pairs are exchanged by their source alone, and scores are those of the plain joins."""
    got = M.R.queries["link_prediction"](spark, sf)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(src") == 1 and "Exchange hashpartitioning(dst" not in plan
    edges, z = graphs.co_purchase(spark, sf), features.part_features(spark, sf)
    negative = training.negatives(edges, M.part_nodes(spark, sf), 1)
    plain = training.score_pairs(z, edges.select("src", "dst", F.lit(1).alias("y")).union(negative.select("src", "dst", F.lit(0))), 0)
    assert got.columns == plain.columns and got.exceptAll(plain).isEmpty() and plain.exceptAll(got).isEmpty()


def test_labelled_pairs_of_repeated_edges(spark):
    edges = spark.createDataFrame([(0, 1), (0, 1), (1, 0), (2, 2), (5, 9)], "src long, dst long")
    nodes = spark.range(10).withColumnRenamed("id", "node")
    want = {(r.src, r.dst, 1) for r in edges.collect()} | {(r.src, r.dst, 0) for r in training.negatives(edges.distinct(), nodes, 3).collect()}
    got = [tuple(r) for r in training.labelled_pairs(edges, nodes, 3).collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_edges_travel_packed_and_are_labelled_block_by_block(spark, monkeypatch):
    """One exchange of packed blocks and nothing sorted or aggregated by row; repeats meet across packs, and any number survives the packing."""
    rng = np.random.default_rng(3)
    u, v = rng.integers(0, 3000, 20_000), rng.integers(0, 40, 20_000)
    u[:50], v[:50] = u[:50] + (1 << 40), v[:50] - 20
    nodes = spark.range(41).withColumnRenamed("id", "node")
    plan = training.labelled_pairs(spark.createDataFrame([(1, 2)], "src long, dst long"), nodes, 1)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(src_block") == 1 and "Aggregate" not in plan
    monkeypatch.setattr(training, "PACKED_EDGES", 3000)
    monkeypatch.setattr(training, "ROWS_OUT", 7)
    batches = [training.pa.RecordBatch.from_arrays([training.pa.array(u[i : i + 1000]), training.pa.array(v[i : i + 1000])], ["src", "dst"]) for i in range(0, 20_000, 1000)]
    packs = list(training._packed(iter(batches)))
    assert len(packs) > 5
    rows = training.pa.Table.from_batches(packs).sort_by("src_block")
    got = [tuple(r.values()) for b in training._labelled(iter(rows.to_batches(max_chunksize=100)), 41, 2, 42) for r in b.to_pylist()]
    edges = {(int(a), int(b)) for a, b in zip(u, v, strict=True)}
    drawn = {(a, (a * 7919 + b * 104_729 + t * 1_299_709 + 42) % 41) for a, b in edges for t in (1, 2)}
    want = {(*e, 1) for e in edges} | {(*e, 0) for e in drawn - edges if e[0] != e[1]}
    assert len(got) == len(set(got)) and set(got) == want


def test_runs_that_share_gradients_train_the_same(spark, monkeypatch):
    """What an earlier delay has computed under equal weights is not computed again, and the curve and weights stay."""
    edges, feats = graphs.toy(spark)
    labels = feats.select("node", (F.col("node") % 2).cast("int").alias("y"))
    layers, batches, calls, whole = models.build("sage", [4, 3, 2], seed=5), [], [], training.backward
    for lo in (1, 5):
        start = feats.where(F.col("node").between(lo, lo + 1)).select(F.lit(0).cast("long").alias("batch"), "node")
        batches.append((sampling.full_blocks(edges, start, 2), start))
    monkeypatch.setattr(training, "backward", lambda *a: calls.append(1) or whole(*a))
    alone, curve = training.train(edges, feats, labels, layers, batches, 4, 2, n=2, epochs=1, delay=3)
    ready, known = training.prepared(edges, feats, layers, batches, 4, 2), {}
    training.train(edges, feats, labels, layers, batches, 4, 2, n=2, epochs=1, delay=0, ready=ready, known=known)
    got, told = training.train(edges, feats, labels, layers, batches, 4, 2, n=2, epochs=1, delay=3, ready=ready, known=known)
    assert len(calls) == 2 + 2 + 1
    assert all(np.allclose(a.nbr, b.nbr) and np.allclose(a.own, b.own) for a, b in zip(got, alone, strict=True))
    assert np.isclose(told[0][3], curve[0][3]) and told[0][4] > 0
