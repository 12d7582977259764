"""The min-cut baseline on graphs that matching does not shrink."""

import pytest

from slicegraph.operators import partitioners as P


def clique(ids):
    return [(a, b) for a in ids for b in ids if a != b]


SHAPES = {
    "star": [(0, v) for v in range(1, 3000)],
    "pairs": [(2 * v, 2 * v + 1) for v in range(1500)],
    "ring": [(v, (v + 1) % 3000) for v in range(3000)],
    "cliques": [e for c in range(300) for e in clique(range(10 * c, 10 * c + 10))] + [(10 * c, 10 * c + 10) for c in range(299)],
}


@pytest.mark.parametrize("shape", SHAPES)
def test_min_edge_cut_takes_any_graph(spark, shape):
    edges = spark.createDataFrame(SHAPES[shape], "src long, dst long")
    got = {r.node: r.part for r in P.min_edge_cut(edges, 4, coarse=40, passes=1, most_edges=1500).collect()}
    assert set(got) == {v for e in SHAPES[shape] for v in e}
    loads = [list(got.values()).count(p) for p in range(4)]
    assert max(loads) <= 1.1 * len(got) / 4
    cut = sum(got[a] != got[b] for a, b in SHAPES[shape]) / len(SHAPES[shape])
    assert cut < {"star": 0.8, "pairs": 0.5, "ring": 0.4, "cliques": 0.4}[shape]


def test_partition_sweep_takes_pages_that_share_few_targets(spark, tmp_path):
    """A link's target is the only neighbour of each page, so matching pairs hardly any; each scheme still places the whole graph."""
    from slicegraph.queries import workloads as W

    spark.range(27_000).selectExpr("id as page_id", "concat('<a href=\"/t', id % 7, '\">x</a>') as html").write.parquet(f"{tmp_path}/pages.parquet")
    got = {r.scheme: r for r in W.partition_sweep(spark, str(tmp_path)).collect()}
    assert set(got) == {"hash", "min_edge_cut", "label_propagation", "vertex_cut", "grid", "three_d"}
    # Both directions of each page's link, and 64 dims of each of the 27,007 nodes.
    assert {got[s].n_bytes for s in ("hash", "min_edge_cut", "label_propagation")} == {54_000 * 16 + 27_007 * 64 * 4}
    assert got["min_edge_cut"].edge_cut < got["hash"].edge_cut


@pytest.mark.parametrize("query", ["part_epoch", "partition_table", "partition_sweep"])
def test_an_epoch_has_a_batch_for_every_node(spark, tmp_path, monkeypatch, query):
    """The remote share under the hash is that of all nodes' neighbourhoods, over several turns, and not that of a few seeds."""
    from slicegraph.queries import workloads as W

    spark.range(30).selectExpr("id as page_id", "concat('<a href=\"/t', id % 5, '\">x</a><a href=\"/t', id % 7, '\">y</a>') as html").write.parquet(f"{tmp_path}/pages.parquet")
    # Two or three parts an order; part 30 is in none.
    spark.range(30).selectExpr("id as l_orderkey", "explode(array(id, (id + 1) % 30, (id * id) % 30)) as l_partkey").write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.range(31).selectExpr("id as p_partkey").write.parquet(f"{tmp_path}/part.parquet")
    spark.range(4).selectExpr("id as vec_id", "transform(sequence(1, 64), i -> cast((id + i) % 3 as float)) as embedding").write.parquet(f"{tmp_path}/embeddings.parquet")
    monkeypatch.setattr(W, "_schemes", lambda edges: {"hash": lambda: P.node_hash(edges, W.N)})
    monkeypatch.setattr(W, "FANOUTS", (100, 100), raising=False)
    monkeypatch.setattr(W, "TURN_ROWS", 250_000, raising=False)
    edges, feats, _ = W.graph(spark, str(tmp_path), "G4" if query == "partition_sweep" else "G1")
    near = {r.node: {r.node} for r in feats.collect()}
    for r in edges.collect():
        near[r.dst].add(r.src)
    owner = {v: (v % 2**31 * 2654435761 % 2**32 * W.N) >> 32 for v in near}
    needs = [(v, u) for v in near for u in set().union(*(near[w] for w in near[v]))]
    (got,) = W.R.queries[query](spark, str(tmp_path)).collect()
    assert got.scheme == "hash" and got.epoch_s > 0
    assert got.remote_share == pytest.approx(sum(owner[v] != owner[u] for v, u in needs) / len(needs))


def test_blocks_from_the_drawable_edges_are_those_of_the_graph(spark):
    from slicegraph.operators import graphs, sampling

    edges = graphs.skewed(spark, 60, 3000).where("src != dst").distinct()
    start = sampling.minibatches(spark.range(60).withColumnRenamed("id", "node"), 1)
    kept = sampling.drawable(edges, (5, 3))
    assert kept.count() < edges.count()
    for a, b in zip(sampling.sampled_blocks(edges, start, (5, 3)), sampling.sampled_blocks(kept, start, (5, 3)), strict=True):
        assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
