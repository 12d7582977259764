"""Queries of the graph-learning methods, their variants, baselines and measures."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicegraph.functions import hashing
from slicegraph.operators import cost, execution, features, gat, graphs, layout, metrics, models, program, sampling, schedule, training
from slicegraph.operators import partitioners as P
from slicegraph.plans.shared import materialise, shared_path
from slicegraph.queries.registry import Registry
from slicegraph.sources.tables import table

R = Registry()
N, DIMS, HIDDEN, CLASSES, BATCH, FANOUTS = 4, 64, 8, 4, 10, (25, 10)

# -- pieces of SQL -----------------------------------------------------------------

EDGES = f"edges as ({graphs.CO_PURCHASE_SQL})"
NODES = "nodes as (select p_partkey as node from part)"
FEATS = f"feats as ({features.PART_FEATURES_SQL})"


def _hop(name: str, hop: int, fanout: int, frontier: str) -> str:
    key = hashing.priority_sql(42, hop, "src", "dst")
    return f"{name} as (select dst, src from (select dst, src, row_number() over (partition by dst order by {key}, src) as r from edges join {frontier} on dst = node) where r <= {fanout})"


SAMPLE = ", ".join(
    [
        EDGES,
        f"seeds as (select p_partkey as node from part order by {hashing.priority_sql(42, 0, 'p_partkey')}, p_partkey limit {BATCH})",
        _hop("hop1", 1, FANOUTS[0], "seeds"),
        "v1 as (select node from seeds union select src from hop1)",
        _hop("hop2", 2, FANOUTS[1], "v1"),
        "v0 as (select node from v1 union select src from hop2)",
    ]
)


def _sage_terms(name: str, block: str, nodes: str) -> str:
    return f"{name} as (select node as dst, node as src, 1.0 as a, 0.0 as b from {nodes} union all select dst, src, 0.0, 1.0 / count(*) over (partition by dst) from {block})"


def _gcn_terms(name: str, block: str, nodes: str, degree: str) -> str:
    """``degree`` is a relation (node, d) of source degrees."""
    return f"{name} as (select p.dst, p.src, 0.0 as a, 1.0 / sqrt((coalesce(o.d, 0) + 1.0) * (coalesce(s.d, 0) + 1.0)) as b from (select dst, src from {block} union all select node, node from {nodes}) p left join (select dst, count(*) as d from {block} group by dst) o on o.dst = p.dst left join {degree} s on s.node = p.src)"


def _layer(name: str, prev: str, terms: str, f: int, h: int, salts: tuple[int, int | None], act: bool) -> str:
    """``name(node, j, x, p)`` from ``prev(node, j, x)``: products per node, then the sum over terms."""
    own = f"join ({models.dyadic_weights_sql(f, h, salts[1])}) s on s.j = t.j and s.h = n.h" if salts[1] else ""
    total = "sum(a * own + b * nbr)" if salts[1] else "sum(b * nbr)"
    x = f"greatest({total}, 0)" if act else total
    return (
        f"{name}_q as (select node, n.h, sum(x * n.w) as nbr{', sum(x * s.w) as own' if salts[1] else ''} from {prev} t join ({models.dyadic_weights_sql(f, h, salts[0])}) n on n.j = t.j {own} where node in (select src from {terms}) group by node, n.h), "
        f"{name} as (select dst as node, h as j, {x} as x, {total} as p from {terms} join {name}_q on src = node group by dst, h)"
    )


SCALED = "cast(floor(x * 10000 + 0.5003) as bigint)"


def _model_sql(kind: str, prev: str = SAMPLE, blocks: tuple[str, str] = ("hop2", "hop1"), nodes: tuple[str, str] = ("v1", "seeds"), degree: str = "(select dst as node, count(*) as d from edges group by dst)") -> str:
    make = (lambda n, b, v: _gcn_terms(n, b, v, degree)) if kind in ("gcn", "sgcn") else _sage_terms
    salt = (lambda i: (2 * i + 1, None)) if kind in ("gcn", "sgcn") else (lambda i: (2 * i + 1, 2 * i + 2))
    return f"with {prev}, {FEATS}, {make('t1', blocks[0], nodes[0])}, {make('t2', blocks[1], nodes[1])}, {_layer('l1', 'feats', 't1', DIMS, HIDDEN, salt(0), kind != 'sgcn')}, {_layer('l2', 'l1', 't2', HIDDEN, CLASSES, salt(1), False)} select node, j, {SCALED} as v from l2"


def scaled(z: DataFrame) -> DataFrame:
    """(node, j, v): components in ten-thousandths; the odd offset keeps dyadic values off the edges of the bins."""
    return z.select("node", F.posexplode("x").alias("j", "x")).select("node", F.col("j").cast("long").alias("j"), F.floor(F.col("x") * 10000 + 0.5003).cast("long").alias("v"))


# -- shared plans ------------------------------------------------------------------


def part_nodes(spark, sf_dir):
    return table(spark, sf_dir, "part", ["p_partkey"]).select(F.col("p_partkey").alias("node"))


def sample(spark, sf_dir, b: int = BATCH, fanouts: tuple[int, ...] = FANOUTS):
    """(edges, seeds, blocks) on the co-purchase graph; seeds and blocks are written, as every layer and slice reads them again."""
    edges = graphs.co_purchase(spark, sf_dir)
    start = materialise(sampling.seeds(part_nodes(spark, sf_dir), b), "seeds")
    blocks, frontier = [], start
    for hop, f in enumerate(fanouts, 1):
        blocks.append(materialise(sampling._sampled_hop(edges, frontier, f, hop, 42), "block"))
        frontier = sampling._grow(frontier, blocks[-1])
    return edges, start, blocks[::-1]


def _model(kind: str) -> list[models.Layer]:
    return models.build(kind, [DIMS, HIDDEN, CLASSES])


def _degrees(edges):
    return graphs.degree(edges).select("node", "indeg")


def run_model(spark, sf_dir, kind: str, strategy: str = "hybrid", backend: str = "auto", n: int = N):
    edges, start, blocks = sample(spark, sf_dir)
    feats = features.part_features(spark, sf_dir)
    degrees = _degrees(edges) if kind in ("gcn", "sgcn") else None
    if strategy == "pull":
        return execution.feature_pull(blocks, start, feats, _model(kind), degrees)
    sliced = layout.store_slices(feats, n, DIMS)
    if strategy == "all_layers":
        return execution.model_parallel(blocks, start, sliced, _model(kind), n, degrees)
    return execution.hybrid(blocks, start, sliced, _model(kind), n, degrees, backend)


for _kind, _name in (("sage", "sage_forward"), ("gcn", "gcn_forward"), ("sgcn", "sgcn_forward")):
    R.add(_name, lambda s, d, k=_kind: scaled(run_model(s, d, k)), _model_sql(_kind))
for _name, _how in {"hyb_forward": {}, "hyb_forward_arrow": {"backend": "arrow"}, "hyb_forward_expr": {"backend": "expr"}, "hyb_forward_uneven": {"n": 7}, "fpull_forward": {"strategy": "pull"}, "mpall_forward": {"strategy": "all_layers"}}.items():
    R.add(_name, lambda s, d, h=_how: scaled(run_model(s, d, "sage", **h)), _model_sql("sage"))

FULL = f"{EDGES}, {NODES}"
_FULL_SQL = {k: _model_sql(k, FULL, ("edges", "edges"), ("nodes", "nodes")) for k in ("gcn", "sage")}


def _full(spark, sf_dir, kind, strategy):
    return scaled(execution.full_graph(graphs.co_purchase(spark, sf_dir, kept=True), features.part_features(spark, sf_dir), _model(kind), N, DIMS, strategy))


R.add("fullbatch_gcn", lambda s, d: _full(s, d, "gcn", "pull"), _FULL_SQL["gcn"])
R.add("full_graph_hybrid", lambda s, d: _full(s, d, "gcn", "hybrid"), _FULL_SQL["gcn"])
R.add("embed_all", lambda s, d: _full(s, d, "sage", "hybrid"), _FULL_SQL["sage"])


@R.query(f"with {SAMPLE}, {FEATS}, {_sage_terms('t1', 'hop2', 'v1')}, q as (select node, t.j // 16 as slice, n.h, sum(x * n.w) as nbr, sum(x * s.w) as own from feats t join ({models.dyadic_weights_sql(DIMS, HIDDEN, 1)}) n on n.j = t.j join ({models.dyadic_weights_sql(DIMS, HIDDEN, 2)}) s on s.j = t.j and s.h = n.h where node in (select node from v0) group by 1, 2, 3) select slice, dst as node, h as j, cast(floor(sum(a * own + b * nbr) * 10000 + 0.5003) as bigint) as v from t1 join q on src = node group by all")
def slice_partials(spark, sf_dir):
    """What each slice alone contributes to layer 1 before the merge."""
    _, start, blocks = sample(spark, sf_dir)
    layer = _model("sage")[0]
    sliced = layout.slice_features(features.part_features(spark, sf_dir), N, DIMS)
    rows = execution.ship(execution.all_terms(blocks, start, _model("sage"))[0])
    out = None
    for s, (lo, width) in enumerate(layout.widths(DIMS, N)):
        part = execution.merge(execution.weighted(sliced.where(F.col("slice") == s).join(rows, F.col("node") == F.col("src")), layer, lo, width), HIDDEN)
        part = scaled(part.select(F.col("dst").alias("node"), F.array(*[f"z{h}" for h in range(HIDDEN)]).alias("x"))).withColumn("slice", F.lit(s).cast("long"))
        out = part if out is None else out.union(part)
    return out.select("slice", "node", "j", "v")


@R.query(
    f"with {SAMPLE}, {FEATS}, "
    + "q as (select node, n.h, n.w as wn, s.w as ws, x, t.j from feats t join ("
    + models.dyadic_weights_sql(DIMS, HIDDEN, 1)
    + ") n on n.j = t.j join ("
    + models.dyadic_weights_sql(DIMS, HIDDEN, 2)
    + ") s on s.j = t.j and s.h = n.h where node in (select node from v0)), "
    + "m1 as (select dst, j, max(x) as x from hop2 join feats on src = node group by dst, j), "
    + f"l1 as (select v.node, h as j, greatest(sum(q.x * ws + coalesce(m1.x, 0) * wn), 0) as x from v1 v join q on q.node = v.node left join m1 on m1.dst = v.node and m1.j = q.j group by v.node, h), "
    + f"w2 as (select n.j, n.h, n.w as wn, s.w as ws from ({models.dyadic_weights_sql(HIDDEN, CLASSES, 3)}) n join ({models.dyadic_weights_sql(HIDDEN, CLASSES, 4)}) s on s.j = n.j and s.h = n.h), "
    + "m2 as (select dst, j, max(x) as x from hop1 join l1 on src = node group by dst, j) "
    + f"select v.node, w2.h as j, cast(floor(sum(l1.x * ws + coalesce(m2.x, 0) * wn) * 10000 + 0.5003) as bigint) as v from seeds v join l1 on l1.node = v.node join w2 on w2.j = l1.j left join m2 on m2.dst = v.node and m2.j = l1.j group by v.node, w2.h"
)
def sage_pool(spark, sf_dir):
    """Element-wise max in place of the mean."""
    return scaled(run_model(spark, sf_dir, "sage_pool"))


@R.query(
    f"with {FULL}, seeds as (select node from nodes order by {hashing.priority_sql(42, 0, 'node')}, node limit {BATCH}), {FEATS}, {_gcn_terms('t', 'edges', 'nodes', '(select dst as node, count(*) as d from edges group by dst)')}, "
    + "near as (select src as node from t where dst in (select node from seeds)), "
    + "p1 as (select dst as node, j, sum(b * x) as x from t join feats on src = node where dst in (select node from near) group by dst, j), p2 as (select dst as node, j, sum(b * x) as x from t join p1 on src = node where dst in (select node from seeds) group by dst, j) "
    + f"select node, h as j, cast(floor(sum(x * w) * 10000 + 0.5003) as bigint) as v from p2 join ({models.dyadic_weights_sql(DIMS, CLASSES, 1)}) w on w.j = p2.j group by node, h"
)
def sgcn_collapsed(spark, sf_dir):
    """All propagations inside the slices, one merge at the seeds."""
    start = sampling.seeds(part_nodes(spark, sf_dir), BATCH)
    return scaled(execution.collapsed(graphs.co_purchase(spark, sf_dir, kept=True), features.part_features(spark, sf_dir), start, models.dyadic_weights(DIMS, CLASSES, 1), N, 2))


HEADS, WIDE = 2, 4


def _gat_sql(name: str, prev: str, block: str, nodes: str, f: int, salt: int, act: bool, mean: bool) -> str:
    vec = lambda base: " union all ".join(f"select {t} as t, h as i, w / 4 as c from ({models.dyadic_weights_sql(1, WIDE, salt + base + t)})" for t in range(HEADS))
    w = " union all ".join(f"select {t} as t, j, h as i, w from ({models.dyadic_weights_sql(f, WIDE, salt + t)})" for t in range(HEADS))
    x = "sum(al * z)" if not mean else f"sum(al * z) / {HEADS}"
    group = f"a.t * {WIDE} + i" if not mean else "i"
    return (
        f"{name}_pairs as (select dst, src from {block} union select node, node from {nodes}), "
        f"{name}_z as (select node, t, i, sum(x * w) as z from {prev} p join ({w}) w on w.j = p.j where node in (select src from {name}_pairs) group by node, t, i), "
        f"{name}_s as (select node, z.t, sum(z * a.c) as l, sum(z * b.c) as r from {name}_z z join ({vec(50)}) a on a.t = z.t and a.i = z.i join ({vec(90)}) b on b.t = z.t and b.i = z.i group by node, z.t), "
        f"{name}_e as (select dst, src, d.t, case when d.l + s.r > 0 then d.l + s.r else (d.l + s.r) * 0.2 end as e from {name}_pairs join {name}_s d on d.node = dst join {name}_s s on s.node = src and s.t = d.t), "
        f"{name}_m as (select *, exp(e - max(e) over (partition by dst, t)) as w from {name}_e), "
        f"{name}_a as (select dst, src, t, w / sum(w) over (partition by dst, t) as al from {name}_m), "
        f"{name} as (select dst as node, {group} as j, {'greatest(' + x + ', 0)' if act else x} as x from {name}_a a join {name}_z z on z.node = src and z.t = a.t group by dst, {group})"
    )


GAT_SQL = f"with {SAMPLE}, {FEATS}, {_gat_sql('l1', 'feats', 'hop2', 'v1', DIMS, 0, True, False)}, {_gat_sql('l2', 'l1', 'hop1', 'seeds', HEADS * WIDE, 7, False, True)} select node, j, {SCALED} as v from l2"


def _gat(spark, sf_dir, form):
    _, start, blocks = sample(spark, sf_dir)
    sliced = layout.store_slices(features.part_features(spark, sf_dir), N, DIMS)
    nodes = execution.frontiers(blocks, start)
    h = form(blocks[0], nodes[0], sliced, gat.build(DIMS, HEADS, WIDE, 0), N)
    return scaled(gat.upper(blocks[1], nodes[1], h, gat.build(HEADS * WIDE, HEADS, WIDE, 7, mean=True, act="none")))


R.add("gat_forward", lambda s, d: _gat(s, d, gat.form_a), GAT_SQL)
R.add("gat_forward_b", lambda s, d: _gat(s, d, gat.form_b), GAT_SQL)

# -- backward ----------------------------------------------------------------------

BACK_SQL = (
    f"with {SAMPLE}, {FEATS}, {_sage_terms('t1', 'hop2', 'v1')}, {_sage_terms('t2', 'hop1', 'seeds')}, {_layer('l1', 'feats', 't1', DIMS, HIDDEN, (1, 2), True)}, {_layer('l2', 'l1', 't2', HIDDEN, CLASSES, (3, 4), False)}, "
    + f"s as (select node, j, exp(x - max(x) over (partition by node)) as e from l2), d2 as (select node, j, (e / sum(e) over (partition by node) - case when j = node % {CLASSES} then 1 else 0 end) / {BATCH} as d from s), "
    + "g2 as (select 2 as layer, l1.j as dim, d2.j as h, sum(b * x * d) as nbr, sum(a * x * d) as own from t2 join d2 on d2.node = dst join l1 on l1.node = src group by l1.j, d2.j), "
    + f"g1 as (select src as node, n.j, sum(d * (a * s.w + b * n.w)) as g from t2 join d2 on d2.node = dst join ({models.dyadic_weights_sql(HIDDEN, CLASSES, 3)}) n on n.h = d2.j join ({models.dyadic_weights_sql(HIDDEN, CLASSES, 4)}) s on s.h = n.h and s.j = n.j group by src, n.j), "
    + "d1 as (select node, j, case when p > 0 then g else 0 end as d from g1 join l1 using (node, j)), "
    + "w1 as (select 1 as layer, f.j as dim, d1.j as h, sum(b * f.x * d) as nbr, sum(a * f.x * d) as own from t1 join d1 on d1.node = dst join feats f on f.node = src group by f.j, d1.j) "
    + "select layer, dim, h, cast(floor(nbr * 10000 + 0.5003) as bigint) as nbr, cast(floor(own * 10000 + 0.5003) as bigint) as own from (select * from g2 union all select * from w1)"
)


def _gradients(spark, sf_dir, strategy):
    _, start, blocks = sample(spark, sf_dir)
    feats, layers = features.part_features(spark, sf_dir), _model("sage")
    sliced = layout.store_slices(feats, N, DIMS)
    rows = [training.materialise(t, "terms") for t in execution.all_terms(blocks, start, layers)]
    kept = training.forward_kept(strategy, rows, sliced, feats, layers, N, training.materialise)
    labels = part_nodes(spark, sf_dir).withColumn("y", (F.col("node") % CLASSES).cast("int"))
    delta = training.node_classification(kept[-1], labels, CLASSES).select("batch", "node", F.col("delta").alias("g"))
    grads = training.backward(strategy, rows, kept, sliced, feats, layers, N, delta)
    out = [(i, j, h, int(np.floor(g["nbr"][j, h] * 10000 + 0.5003)), int(np.floor(g["own"][j, h] * 10000 + 0.5003))) for i, g in enumerate(grads, 1) for j in range(g["nbr"].shape[0]) for h in range(g["nbr"].shape[1])]
    return spark.createDataFrame(out, "layer int, dim long, h long, nbr long, own long")


R.add("hyb_backward", lambda s, d: _gradients(s, d, "hybrid"), BACK_SQL)
R.add("fpull_backward", lambda s, d: _gradients(s, d, "pull"), BACK_SQL)

# -- layouts -------------------------------------------------------------------------


@R.query(f"select p_partkey as node, {hashing.owner_sql('p_partkey', N)} as owner from part")
def hash_nodes(spark, sf_dir):
    return layout.assign_owner(part_nodes(spark, sf_dir), "node", N)


@R.query(f"with {EDGES} select src, dst, {hashing.owner_sql('dst', N)} as owner from edges")
def edges_with_in_node(spark, sf_dir):
    return layout.place_edges_1d(graphs.co_purchase(spark, sf_dir), N)


@R.query(f"with {FEATS} select node, cast(j // 16 as int) as slice, cast(j // 16 * 16 as int) as lo, j % 16 as at, x from feats")
def slice_features(spark, sf_dir):
    return layout.slice_features(features.part_features(spark, sf_dir), N, DIMS).select("node", "slice", "lo", F.posexplode("x").alias("at", "x")).withColumn("at", F.col("at").cast("long"))


@R.query(f"with {EDGES}, per as (select {hashing.owner_sql('dst', N)} as owner, count(*) as n_rows from edges group by 1) select owner, n_rows, n_rows / (select avg(n_rows) from per) as load from per")
def work_balance(spark, sf_dir):
    return layout.work_balance(layout.place_edges_1d(graphs.co_purchase(spark, sf_dir), N))


@R.query(f"with {FEATS} select node, k as j, x from feats join range(100) r(k) on j = k % {DIMS}")
def resize_dims(spark, sf_dir):
    return features.resize_dims(features.part_features(spark, sf_dir), 100).select("node", F.posexplode("x").alias("j", "x")).withColumn("j", F.col("j").cast("long"))


@R.query(f"select p_partkey as node, j, {hashing.dyadic_sql('p_partkey', 'j')} as x from part, range(16) r(j)")
def random_features(spark, sf_dir):
    return features.synthetic(part_nodes(spark, sf_dir), 16).select("node", F.posexplode("x").alias("j", "x")).withColumn("j", F.col("j").cast("long"))


@R.query()
def labelled_ratio(spark, sf_dir):
    return features.planted_labels(part_nodes(spark, sf_dir), 0.3).groupBy("split", "y").count()


@R.query(f"with {EDGES}, seeds as (select p_partkey as node from part order by {hashing.priority_sql(42, 0, 'p_partkey')}, p_partkey limit {BATCH}) select 0::bigint as batch, dst, src from edges join seeds on dst = node")
def replicate_structure(spark, sf_dir):
    """One hop with the structure on every machine: no exchange of edges."""
    edges = layout.replicate_structure(graphs.co_purchase(spark, sf_dir))
    return sampling._full_hop(edges, sampling.seeds(part_nodes(spark, sf_dir), BATCH))


@R.query(f"with {EDGES}, {FEATS} select 'structure' as kind, {hashing.owner_sql('dst', N)} as place, count(*) as n_rows from edges group by 2 union all select 'features', cast(j // 16 as int), count(distinct node) from feats group by 2")
def lay_out(spark, sf_dir):
    e, x = layout.lay_out(graphs.co_purchase(spark, sf_dir), features.part_features(spark, sf_dir), lambda g: layout.place_edges_1d(g, N), lambda f: layout.slice_features(f, N, DIMS))
    return e.groupBy(F.lit("structure").alias("kind"), F.col("owner").alias("place")).agg(F.count("*").alias("n_rows")).union(x.groupBy(F.lit("features"), "slice").agg(F.count("*")))


# -- partitioners --------------------------------------------------------------------

_CUT = hashing.owner_sql("(src % 1000003) * 31 + (dst % 1000003) * 17", N)
_GRID = f"{hashing.owner_sql('src', 2)} * 2 + {hashing.owner_sql('dst + 7', 2)}"
_BY_HASH = f"owners as (select distinct src as node, {hashing.owner_sql('src', N)} as part from edges)"


@R.query(f"with {EDGES}, {_BY_HASH} select node, part from owners")
def part_hash(spark, sf_dir):
    return P.node_hash(graphs.co_purchase(spark, sf_dir), N)


@R.query(f"with {EDGES} select src, dst, {_CUT} as part from edges")
def part_vertexcut(spark, sf_dir):
    return P.random_vertex_cut(graphs.co_purchase(spark, sf_dir), N)


@R.query(f"with {EDGES} select src, dst, {_GRID} as part from edges")
def part_grid(spark, sf_dir):
    return P.grid_cut(graphs.co_purchase(spark, sf_dir), 2, 2)


@R.query(f"with {EDGES} select src, dst, cast(layer as int) as layer, cast(layer * 2 + {hashing.owner_sql('(src % 1000003) * 31 + (dst % 1000003) * 17', 2)} as int) as part from edges, range(2) r(layer)")
def part_three_d(spark, sf_dir):
    return P.three_d(graphs.co_purchase(spark, sf_dir), N, 2)


@R.query()
def part_mincut(spark, sf_dir):
    return P.min_edge_cut(graphs.co_purchase(spark, sf_dir), N, coarse=500, passes=2)


@R.query()
def part_labelprop(spark, sf_dir):
    return P.label_propagation(graphs.co_purchase(spark, sf_dir), N, iters=3)


@R.query(f"with {EDGES}, parts as (select src, dst, {_CUT} as part from edges) select distinct node, part from (select src as node, part from parts union all select dst, part from parts)")
def part_feature_replicas(spark, sf_dir):
    return P.feature_replicas(P.random_vertex_cut(graphs.co_purchase(spark, sf_dir), N))


@R.query()
def part_online_rebalance(spark, sf_dir):
    edges = graphs.order_part(spark, sf_dir)
    cost_ = edges.groupBy(F.col("dst").alias("node")).agg(F.count("*").cast("double").alias("cost"))
    return P.online_rebalance(P.node_hash(edges, N), cost_, N)


@R.query(f"with {EDGES}, {_BY_HASH} select count(*) as n_edges, cast(sum(case when a.part <> b.part then 1 else 0 end) as bigint) as n_cut from edges join owners a on a.node = src join owners b on b.node = dst")
def edge_cut(spark, sf_dir):
    edges = graphs.co_purchase(spark, sf_dir)
    return P.edge_cut(edges, P.node_hash(edges, N))


@R.query(f"with {EDGES}, parts as (select src, dst, {_GRID} as part from edges), r as (select distinct node, part from (select src as node, part from parts union all select dst, part from parts)) select count(*) as n_replicas, count(distinct node) as n_nodes from r")
def replication_factor(spark, sf_dir):
    return P.replication(P.grid_cut(graphs.co_purchase(spark, sf_dir), 2, 2))


@R.query(f"with {EDGES}, parts as (select src, dst, {_CUT} as part from edges), r as (select distinct node, part from (select src as node, part from parts union all select dst, part from parts)) select a.part, a.e as structure_bytes, b.f as feature_bytes from (select part, count(*) * 16 as e from parts group by part) a join (select part, count(*) * 100 * 4 as f from r group by part) b on a.part = b.part")
def part_memory(spark, sf_dir):
    return P.memory(P.random_vertex_cut(graphs.co_purchase(spark, sf_dir), N), 100)


@R.query(f"with {SAMPLE}, owners as (select p_partkey as node, {hashing.owner_sql('p_partkey', N)} as part from part), s as (select row_number() over (order by {hashing.priority_sql(42, 0, 'node')}, node) - 1 as batch, node from seeds), one as (select batch, src as node from s join hop1 on dst = node), hops as (select 1 as hop, batch, node from one union select 2, f.batch, h.src from (select batch, node from s union select batch, node from one) f join hop2 h on h.dst = f.node) select hop, count(*) as n_nodes, cast(sum(case when o.part <> p.part then 1 else 0 end) as bigint) as n_remote from hops h join owners o on o.node = h.node join s on s.batch = h.batch join owners p on p.node = s.node group by hop")
def remote_share_by_hop(spark, sf_dir):
    edges, nodes = graphs.co_purchase(spark, sf_dir), part_nodes(spark, sf_dir)
    start = sampling.minibatches(sampling.seeds(nodes, BATCH).select("node"), 1)
    owners = nodes.select("node", hashing.owner(F.col("node"), N).alias("part"))
    return P.remote_share(sampling.sampled_blocks(edges, start, FANOUTS), start, owners)


@R.query(f"with {EDGES}, {_BY_HASH}, per as (select part, count(*) as load from owners group by part) select max(load) as max_load, cast(sum(load) as bigint) as total_load, count(*) as n_parts from per")
def part_balance(spark, sf_dir):
    return P.balance(P.node_hash(graphs.co_purchase(spark, sf_dir), N))


# -- sampling --------------------------------------------------------------------------


@R.query(f"select cast((row_number() over (order by {hashing.priority_sql(42, 0, 'p_partkey')}, p_partkey) - 1) // {BATCH} as bigint) as batch, p_partkey as node from part")
def minibatches(spark, sf_dir):
    return sampling.minibatches(part_nodes(spark, sf_dir), BATCH)


@R.query(f"with {EDGES.replace(' as (', ' as materialized (', 1)}, seeds as (select p_partkey as node from part order by {hashing.priority_sql(42, 0, 'p_partkey')}, p_partkey limit {BATCH}), h1 as (select dst, src from edges join seeds on dst = node), v1 as (select node from seeds union select src from h1) select cast(2 as int) as layer, dst, src from h1 union all select 1, dst, src from edges where dst in (select node from v1)")
def khop_full(spark, sf_dir):
    blocks = sampling.full_blocks(graphs.co_purchase(spark, sf_dir), sampling.seeds(part_nodes(spark, sf_dir), BATCH), 2)
    return blocks[1].select(F.lit(2).alias("layer"), "dst", "src").union(blocks[0].select(F.lit(1), "dst", "src"))


SAMPLED_SQL = f"with {SAMPLE} select cast(2 as int) as layer, dst, src from hop1 union all select 1, dst, src from hop2"


@R.query(SAMPLED_SQL)
def khop_sampled(spark, sf_dir):
    _, _, blocks = sample(spark, sf_dir)
    return blocks[1].select(F.lit(2).alias("layer"), "dst", "src").union(blocks[0].select(F.lit(1), "dst", "src"))


@R.query(SAMPLED_SQL)
def khop_sampled_prefilter(spark, sf_dir):
    """The hub-safe form draws the same sample."""
    edges = graphs.co_purchase(spark, sf_dir)
    blocks = sampling.sampled_blocks(edges, sampling.seeds(part_nodes(spark, sf_dir), BATCH), FANOUTS, prefilter=3.0)
    return blocks[1].select(F.lit(2).alias("layer"), "dst", "src").union(blocks[0].select(F.lit(1), "dst", "src"))


@R.query()
def sampled_replacement(spark, sf_dir):
    return sampling.sampled_with_replacement(graphs.co_purchase(spark, sf_dir), sampling.seeds(part_nodes(spark, sf_dir), BATCH), 5)


@R.query(f"with {SAMPLE} select cast(2 as int) as layer, node from seeds union all select 1, node from v1 union all select 0, node from v0")
def layer_nodes(spark, sf_dir):
    _, start, blocks = sample(spark, sf_dir)
    return sampling.layer_nodes(blocks, start).select("layer", "node")


@R.query(f"with {SAMPLE} select cast(2 as int) as layer, (select count(*) from seeds) as n_nodes, (select count(*) from hop1) as n_edges union all select 1, (select count(*) from v1), (select count(*) from hop2) union all select 0, (select count(*) from v0), 0")
def block_sizes(spark, sf_dir):
    _, start, blocks = sample(spark, sf_dir)
    return sampling.sizes(blocks, start).select("layer", "n_nodes", "n_edges")


_SOME = f"seeds as (select p_partkey as node from part order by {hashing.priority_sql(42, 0, 'p_partkey')}, p_partkey limit 3)"


def _explosion_sql(hops: int) -> str:
    grown = ", ".join(f"v{h} as materialized (select node from {f'v{h - 1}' if h > 1 else 'seeds'} union select src from edges where dst in (select node from {f'v{h - 1}' if h > 1 else 'seeds'}))" for h in range(1, hops + 1))
    return f"with {EDGES.replace(' as (', ' as materialized (', 1)}, {_SOME}, {grown} " + " union all ".join(f"select {h} as hop, (select count(*) from v{h}) as n_nodes" for h in range(1, hops + 1))


@R.query(_explosion_sql(4))
def explosion(spark, sf_dir, hops: int = 4):
    """Distinct nodes after each of ``hops`` full hops; a hop keeps nodes alone, written, so its edges are never held."""
    edges = materialise(graphs.co_purchase(spark, sf_dir), "edges")
    frontier, out = sampling.seeds(part_nodes(spark, sf_dir), 3).select("node"), None
    for h in range(1, hops + 1):
        reached = edges.join(frontier.select(F.col("node").alias("dst")), "dst", "left_semi").select(F.col("src").alias("node"))
        frontier = materialise(frontier.union(reached).distinct(), "frontier")
        row = frontier.agg(F.count("*").alias("n_nodes")).select(F.lit(h).alias("hop"), "n_nodes")
        out = row if out is None else out.union(row)
    return out


@R.query(f"with {SAMPLE}, {FEATS} select node, count(*) as dims, sum(x) as total from feats where node in (select node from v0) group by node")
def feature_fetch(spark, sf_dir):
    """The baseline's pull of whole vectors."""
    _, start, blocks = sample(spark, sf_dir)
    x = execution.fetch(blocks, start, features.part_features(spark, sf_dir))
    return x.select("node", F.size("x").cast("long").alias("dims"), F.aggregate("x", F.lit(0.0), lambda a, v: a + v).alias("total"))


# -- tasks and measures ------------------------------------------------------------------


@R.query()
def node_classification(spark, sf_dir):
    labels = part_nodes(spark, sf_dir).withColumn("y", (F.col("node") % CLASSES).cast("int"))
    return training.node_classification(run_model(spark, sf_dir, "sage"), labels, CLASSES)


_PAIRS = "select o_custkey as src, l_partkey as dst from lineitem join orders on l_orderkey = o_orderkey group by all"


@R.query(f"with edges as ({_PAIRS}), nodes as ({_PAIRS.replace('o_custkey as src, l_partkey as dst', 'l_partkey as node')}) select * from ({training.NEGATIVES_SQL.format(top=3)}) n where src <> dst and not exists (select 1 from edges e where e.src = n.src and e.dst = n.dst)")
def negative_edges(spark, sf_dir):
    edges = graphs.customer_part(spark, sf_dir)
    return training.negatives(edges, edges.select(F.col("dst").alias("node")).distinct(), 2)


@R.query()
def link_prediction(spark, sf_dir):
    # Orders may repeat a pair: equal rows meet where negatives are drawn.
    edges = graphs.both_ways(graphs.bought_together(spark, sf_dir))
    return training.score_pairs(features.part_features(spark, sf_dir), training.labelled_pairs(edges, part_nodes(spark, sf_dir), 1))


@R.query(f"with {FEATS} select p_brand as grp, j, cast(floor(avg(x) * 10000 + 0.5003) as bigint) as v from feats join part on p_partkey = node where j < 4 group by p_brand, j")
def graph_readout(spark, sf_dir):
    groups = table(spark, sf_dir, "part", ["p_partkey", "p_brand"]).select(F.col("p_partkey").alias("node"), F.col("p_brand").alias("grp"))
    wide = training.graph_readout(features.part_features(spark, sf_dir), groups, 4)
    return wide.unpivot("grp", [f"x{j}" for j in range(4)], "j", "x").select("grp", F.substring("j", 2, 2).cast("long").alias("j"), F.floor(F.col("x") * 10000 + 0.5003).cast("long").alias("v"))


@R.query()
def graph_readout_whole(spark, sf_dir):
    """Mean of all dims per brand, (grp, x0..)."""
    groups = table(spark, sf_dir, "part", ["p_partkey", "p_brand"]).select(F.col("p_partkey").alias("node"), F.col("p_brand").alias("grp"))
    return training.graph_readout(features.part_features(spark, sf_dir), groups, DIMS)


@R.query("select count(*) filter (where quality = 1) as n_pos, count(*) filter (where quality = 0) as n_neg, sum(r) filter (where quality = 1) as rank_sum, (sum(r) filter (where quality = 1) - count(*) filter (where quality = 1) * (count(*) filter (where quality = 1) + 1) / 2.0) / (count(*) filter (where quality = 1) * count(*) filter (where quality = 0)) as auc from (select quality, (rank() over (order by n_chars) + (rank() over (order by n_chars) + count(*) over (partition by n_chars) - 1)) / 2.0 as r from documents join labels using (doc_id))")
def auc(spark, sf_dir):
    rows = table(spark, sf_dir, "documents", ["doc_id", "n_chars"]).join(table(spark, sf_dir, "labels"), "doc_id")
    return metrics.auc(rows.select(F.col("quality").alias("y"), F.col("n_chars").alias("score")))


@R.query("with s as (select quality as y, n_chars as score from documents join labels using (doc_id)), cut as (select min(score) as c from (select score from s where y = 0 order by score desc limit 10)) select count(*) as n_pos, cast(sum(case when score > c then 1 else 0 end) as bigint) as n_hits from s, cut where y = 1")
def hits_at_k(spark, sf_dir):
    rows = table(spark, sf_dir, "documents", ["doc_id", "n_chars"]).join(table(spark, sf_dir, "labels"), "doc_id")
    return metrics.hits_at(rows.select(F.col("quality").alias("y"), F.col("n_chars").alias("score")), 10)


@R.query("select count(*) as n_rows, cast(sum(case when quality = (case when n_chars > 1000 then 1 else 0 end) then 1 else 0 end) as bigint) as n_right from documents join labels using (doc_id)")
def accuracy(spark, sf_dir):
    rows = table(spark, sf_dir, "documents", ["doc_id", "n_chars"]).join(table(spark, sf_dir, "labels"), "doc_id")
    return metrics.accuracy(rows.select(F.col("quality").alias("y"), (F.col("n_chars") > 1000).cast("int").alias("pred")))


# -- cost ----------------------------------------------------------------------------------

_COUNTS = f"{SAMPLE}, c as (select (select count(*) from v0) as v0, (select count(*) from v1) as v1, (select count(*) from seeds) as v2, (select count(*) from hop2) as e1, (select count(*) from hop1) as e2)"


def shape(spark, sf_dir, b: int = BATCH, f: int = DIMS, h: int = HIDDEN, fanouts: tuple[int, ...] = FANOUTS, **more) -> cost.Shape:
    _, start, blocks = sample(spark, sf_dir, b, fanouts)
    rows = {r.layer: r for r in sampling.sizes(blocks, start).collect()}
    k = len(fanouts)
    return cost.Shape(tuple(rows[i].n_nodes if i in rows else 0 for i in range(k + 1)), tuple(rows[i].n_edges if i in rows else 0 for i in range(1, k + 1)), f, h, N, CLASSES, **more)


_COST = {
    "cost_feature_pull": (lambda s: cost.feature_pull(s), f"v0 * {DIMS} * 4"),
    "cost_partials": (lambda s: cost.partial_pull(s), f"{N - 1} * v1 * {HIDDEN} * 4"),
    "cost_structure": (lambda s: cost.block_push(s), f"{N - 1} * e1 * 16"),
    "cost_structure_pull": (lambda s: cost.structure_pull(s), f"(e1 + e2) * 16 * {N - 1} / {N}"),
    "cost_gradient_push": (lambda s: cost.error_push(s), f"{N - 1} * v1 * {HIDDEN} * 4"),
    "cost_weight_sync": (lambda s: cost.weight_sync(s, 2 * HIDDEN * CLASSES), f"2 * {N - 1} / {N} * {2 * HIDDEN * CLASSES} * 4"),
    "cost_fan_in": (lambda s: cost.fan_in(s), f"{N - 1} * v1 / {N} * {HIDDEN} * 4"),
    "cost_layer1_flops": (lambda s: cost.layer1_work(s), f"v1 * {DIMS} * {HIDDEN} / {N}"),
    "cost_transfer": (lambda s: cost.transfer_seconds(cost.feature_pull(s)) * 1e9, f"v0 * {DIMS} * 4 * 8 / 10.0"),
    "cost_activation_ratio": (lambda s: cost.activation_ratio(s) * 1e6, f"v1 * {HIDDEN} * 1e6 / (v0 * {DIMS})"),
    "cost_step_memory": (lambda s: cost.step_memory(s), f"(v0 * {DIMS} + v1 * {HIDDEN} + v2 * {CLASSES}) * 4 + (e1 + e2) * 16 + 4 * ({2 * DIMS * HIDDEN} + {2 * HIDDEN * CLASSES}) * 4"),
    "cost_break_even": (lambda s: cost.break_even(s) * 1e6, f"v0 * {DIMS} * 1e6 / ({N - 1} * v1 * 2)"),
    "cost_gat_form_b": (lambda s: cost.gat_forms(s, HEADS, WIDE)["B"], f"({N - 1} * ({2 * HEADS} * v0 + {HEADS * WIDE} * v1) + e1 * {HEADS}) * 4"),
}
for _name, (_fn, _sql) in _COST.items():
    R.add(_name, lambda s, d, fn=_fn: s.createDataFrame([(int(np.floor(fn(shape(s, d)) + 0.5)),)], "amount long"), f"with {_COUNTS} select cast(floor({_sql} + 0.5) as bigint) as amount from c")


def _total_sql() -> str:
    up, first = 2 * HIDDEN * CLASSES, 2 * DIMS * HIDDEN
    sync = lambda p: f"{round(2 * (N - 1) / N * p * 4)}"
    pull = f"cast((e1 + e2) * 16 * {N - 1} / {N} as bigint)"
    part, layers = f"{N - 1} * v1 * {HIDDEN} * 4", f"{N - 1} * (v1 * {HIDDEN} + v2 * {CLASSES}) * 4"
    cuts = f"cast(v0 * {DIMS} * {N - 1} / {N} * 4 as bigint) + cast(v1 * {HIDDEN} * {N - 1} / {N} * 4 as bigint)"
    rows = [("pull", "structure", pull), ("pull", "forward", f"v0 * {DIMS} * 4"), ("pull", "backward", sync(first + up)), ("hybrid", "structure", pull), ("hybrid", "forward", f"{N - 1} * e1 * 16 + {part}"), ("hybrid", "backward", f"{part} + {sync(up)}"), ("all_layers", "structure", pull), ("all_layers", "forward", layers), ("all_layers", "backward", layers), ("full_batch", "forward", cuts), ("full_batch", "backward", f"{cuts} + {sync(first + up)}")]
    union = " union all ".join(f"select '{a}' as strategy, '{b}' as phase, {c} as bytes from c" for a, b, c in rows)
    return f"with {_COUNTS}, r as ({union}) select strategy, phase, cast(sum(bytes) as bigint) as total_bytes from r group by rollup (strategy, phase)"


_BUDGETS_KB = (64, 256, 1024, 4096)


@R.query(f"with {_COUNTS}, n as (select (v0 * {DIMS} + v1 * {HIDDEN} + v2 * {CLASSES}) * 4 + (e1 + e2) * 16 + 4 * {2 * DIMS * HIDDEN + 2 * HIDDEN * CLASSES} * 4 as needed from c) select cast(kb as bigint) as budget_kb, cast(needed as bigint) as needed_bytes, needed <= kb * 1024 as fits from n, (values {', '.join(f'({k})' for k in _BUDGETS_KB)}) t(kb)")
def memory_verdict(spark, sf_dir):
    """Whether a step fits each budget; false is the out-of-memory verdict."""
    needed = cost.step_memory(shape(spark, sf_dir))
    return spark.createDataFrame([(k, int(needed), cost.fits(needed, k * 1024)) for k in _BUDGETS_KB], "budget_kb long, needed_bytes long, fits boolean")


R.add("cost_total", lambda s, d: cost.compare(s, shape(s, d)), _total_sql())


@R.query(f"with b as (select (count(distinct l_partkey) + {BATCH - 1}) // {BATCH} as n from lineitem) select strategy, cast(n_rounds * (case when strategy = 'full_batch' then 1 else n end) as bigint) as n_rounds from (values ('pull', 1), ('hybrid', 3), ('all_layers', 4), ('full_batch', 4)) t(strategy, n_rounds), b")
def cost_rounds(spark, sf_dir):
    """Communications of one epoch over the minibatches of all parts that were bought; the full batch is one."""
    bought = table(spark, sf_dir, "lineitem", ["l_partkey"]).select(F.col("l_partkey").alias("node")).distinct()
    n = sampling.minibatches(bought, BATCH).agg(F.countDistinct("batch")).first()[0]
    return spark.createDataFrame([(k, cost.rounds(k) * (1 if k == "full_batch" else n)) for k in ("pull", "hybrid", "all_layers", "full_batch")], "strategy string, n_rounds long")




@R.query(f"with {_COUNTS} select h, case when 2 * {N - 1} * v1 * h * 4 < v0 * {DIMS} * 4 then 'hybrid' else 'pull' end as strategy from c, (values (8::bigint), (32), (128), (512)) t(h)")
def advise(spark, sf_dir):
    s = shape(spark, sf_dir)
    return spark.createDataFrame([(h, cost.choose(cost.Shape(s.nodes, s.edges, s.f, h, s.n))) for h in (8, 32, 128, 512)], "h long, strategy string")


@R.query("select * from (values ('features only', 1::bigint, 4::bigint), ('structure only', 2, 1), ('both twice', 2, 2), ('both four', 4, 4), ('neither', 1, 1)) t(situation, copies_g, copies_f)")
def replica_plan(spark, sf_dir):
    gb = 1e9
    cases = [("features only", 100, 200 * gb, 50 * gb, "features", None), ("structure only", 100, 100 * gb, 190 * gb, "structure", None), ("both twice", 100, 90 * gb, 90 * gb, "structure", (2, 2)), ("both four", 100, 40 * gb, 50 * gb, "structure", None), ("neither", 100, 200 * gb, 190 * gb, "structure", None)]
    return spark.createDataFrame([(name, *cost.plan_copies(N, m * gb, g, f, prefer=p, caps=c)) for name, m, g, f, p, c in cases], "situation string, copies_g long, copies_f long")


# -- optimiser and schedule ------------------------------------------------------------------


@R.query("with recursive m as (select sum(l_quantity) / count(l_quantity) as m from lineitem), w as (select 0 as t, 1.0::double as w0, 1.0::double as w1, 1.0::double as w2, 1.0::double as w3 union all select t + 1, w0 - 0.25 * (w3 - m), w0, w1, w2 from w, m where t < 12) select cast(t as bigint) as t, w0 as w from w")
def delayed_sgd(spark, sf_dir):
    """The weight nearest to all quantities by squares: its gradient is its distance from their mean."""
    mean = table(spark, sf_dir, "lineitem", ["l_quantity"]).agg(F.sum("l_quantity") / F.count("l_quantity")).first()[0]
    return spark.createDataFrame(list(enumerate(training.delayed_sgd(lambda w: w - mean, 1.0, 0.25, 3, 12))), "t long, w double")


@R.query("with c as (select c, p, late, phase from range(8) r(c), (values (0, 0, 'M_FWD'), (1, 1, 'D_FWD'), (2, 1, 'D_BWD'), (3, 2, 'M_BWD')) t(p, late, phase) where c - late between 0 and 5) select cast(row_number() over (order by c, p) - 1 as int) as slot, cast(c - late as int) as batch, phase from c")
def static_schedule(spark, sf_dir):
    return schedule.static_schedule(spark, 6)


@R.query("with c as (select c, p, late, phase from range(8) r(c), (values (0, 0, 'M_FWD'), (1, 1, 'D_FWD'), (2, 1, 'D_BWD'), (3, 2, 'M_BWD')) t(p, late, phase) where c - late between 0 and 5), s as (select row_number() over (order by c, p) - 1 as slot, c - late as batch, p from c) select cast(batch as int) as batch, bool_and(p = k) as ordered, cast(max(slot) - min(slot) + 1 as int) as span from (select *, row_number() over (partition by batch order by slot) - 1 as k from s) group by batch")
def schedule_checked(spark, sf_dir):
    return schedule.checked(schedule.static_schedule(spark, 6))


@R.query("select cast(b as int) as batch, cast(greatest(b - 3, 0) as int) as version, cast(b as int) as committed, cast(b - greatest(b - 3, 0) as int) as age from range(6) t(b)")
def pipeline_delays(spark, sf_dir):
    return schedule.delays(schedule.static_schedule(spark, 6)).select("batch", F.col("version").cast("int").alias("version"), "committed", F.col("age").cast("int").alias("age"))


@R.query("with c as (select c, p, late from range(8) r(c), (values (0, 0), (1, 1), (2, 1), (3, 2)) t(p, late) where c - late between 0 and 5), s as (select row_number() over (order by c, p) - 1 as slot, c - late as batch, p from c), o as (select batch, min(slot) filter (where p = 0) as reads, max(slot) filter (where p = 3) as writes from s group by batch), d as (select slot as done from s where p = 3) select cast(batch as int) as batch, (select count(*) from d where done < reads) as version, (select count(*) from d where done < writes) as committed, (select count(*) from d where done < writes and done >= reads) as age from o")
def pipeline_observed_delays(spark, sf_dir):
    """Ages read off the static order of six batches: at most three, by the slots alone."""
    return schedule.observed_delays(schedule.static_schedule(spark, 6))


def _program() -> program.Program:
    step = lambda layer, act: program.Layer("mean", [program.linear(layer.own, layer.nbr)], finish=act)
    first, last = _model("sage")
    return program.Program([step(first, "relu"), step(last, "none")])


@R.query(_model_sql("sage"))
def program_forward(spark, sf_dir):
    """The mean model written in the layer program."""
    _, start, blocks = sample(spark, sf_dir)
    return scaled(_program().embed(blocks, start, layout.store_slices(features.part_features(spark, sf_dir), N, DIMS), N))


@R.query(" union all ".join(f"select cast({layer} as int) as layer, '{name}' as name, cast(j * {cols} + h as bigint) as pos, cast(w as double) as w from ({models.dyadic_weights_sql(rows, cols, salt)})" for layer, name, rows, cols, salt in ((0, "nbr", DIMS, HIDDEN, 1), (0, "own", DIMS, HIDDEN, 2), (1, "nbr", HIDDEN, CLASSES, 3), (1, "own", HIDDEN, CLASSES, 4))))
def weight_log(spark, sf_dir):
    """Weights written to the log at step 7, read back."""
    path = shared_path(spark, "weights")
    training.save_weights(spark, _model("sage"), path, 7)
    rows = spark.read.parquet(path).where("step = 7").select("layer", "name", F.posexplode("w").alias("pos", "w"))
    return rows.select("layer", "name", F.col("pos").cast("long").alias("pos"), "w")


@R.query()
def pipeline_simulate(spark, sf_dir):
    """Six batches whose phases compute 1 s each, two of which send for 4 s."""
    took = {"M_FWD": (1.0, 4.0), "D_FWD": (1.0, 0.0), "D_BWD": (1.0, 4.0), "M_BWD": (1.0, 0.0)}
    return spark.createDataFrame([(k, int(schedule.simulate(took, 6, k))) for k in (1, 3)], "in_flight long, seconds long")


# -- graphs ------------------------------------------------------------------------------------

R.add("graph_co_purchase", graphs.co_purchase, graphs.CO_PURCHASE_SQL)
R.add("graph_order_part", graphs.order_part, graphs.ORDER_PART_SQL)
R.add("graph_customer_part", graphs.customer_part, "select distinct o_custkey as src, l_partkey as dst from lineitem join orders on l_orderkey = o_orderkey")
R.add("graph_page_links", graphs.page_links, """select distinct page_id as src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as target from pages""")
R.add("graph_documents", graphs.shared_rare_words)
R.add("graph_skewed", lambda s, d: graphs.degree(graphs.skewed_lines(s, d)), f"select node, cast(sum(i) as bigint) as indeg, cast(sum(o) as bigint) as outdeg from (select dst as node, 1 as i, 0 as o from ({graphs.SKEWED_SQL}) union all select src, 0, 1 from ({graphs.SKEWED_SQL})) group by node")
R.add("graph_user_events", graphs.user_events)
R.add("graph_toy", graphs.trade, graphs.TRADE_SQL)
R.add("graph_degree", lambda s, d: graphs.degree(graphs.co_purchase(s, d)), f"with {EDGES} select a.node, a.n as indeg, b.n as outdeg from (select dst as node, count(*) as n from edges group by dst) a join (select src as node, count(*) as n from edges group by src) b on a.node = b.node")
R.add("graph_symmetrise", lambda s, d: graphs.symmetrise(graphs.customer_part(s, d)), "with e as (select distinct o_custkey as src, l_partkey as dst from lineitem join orders on l_orderkey = o_orderkey) select src, dst from e union select dst, src from e")
R.add("graph_dedup", lambda s, d: table(s, d, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_suppkey").alias("dst")).distinct(), "select distinct l_orderkey as src, l_suppkey as dst from lineitem")
R.add("graph_self_loops", lambda s, d: graphs.self_loops(materialise(graphs.trade(s, d), "trade")), f"with e as ({graphs.TRADE_SQL}) select src, dst from e where src <> dst union all select v, v from (select src as v from e union select dst from e)")
R.add("graph_triangles", lambda s, d: graphs.triangles(graphs.co_purchase(s, d).where("src < 300 and dst < 300")), f"with {EDGES}, up as (select src as a, dst as b from edges where src < dst and dst < 300) select x.a, count(*) as n_triangles from up x join up y on y.a = x.b join up z on z.a = x.a and z.b = y.b group by x.a")
R.add("graph_triangles_whole", lambda s, d: graphs.triangles(graphs.bought_together(s, d)))
R.add("graph_components", lambda s, d: graphs.components(graphs.co_purchase(s, d)))
R.add("graph_adjacency", lambda s, d: layout.adjacency(graphs.co_purchase(s, d)).select("dst", F.size("nbrs").cast("long").alias("n"), F.element_at("nbrs", 1).alias("first"), F.element_at("nbrs", -1).alias("last")), f"with {EDGES} select dst, count(*) as n, min(src) as first, max(src) as last from edges group by dst")
