"""Queries against their SQL on the smallest tables: a spread over the registries (the driver runs them all)."""

import duckdb
import pytest

from slicegraph.queries import methods, relational, streams, workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["hyb_forward", "fpull_forward", "gat_forward_b", "slice_partials", "sgcn_collapsed", "hyb_backward", "khop_sampled_prefilter", "remote_share_by_hop", "part_three_d", "cost_total", "negative_edges", "auc", "join_asof", "join_range", "join_salted", "agg_vector_mean", "win_softmax", "fn_string", "udtf_walk", "win_session", "toy_sample", "hidden_width", "depth_bytes", "layout_compare", "strong_scaling", "replicate_structure", "memory_verdict", "pipeline_trained_delays", "sliced_store", "join_bucketed"]
REGISTRIES = [m.R for m in (methods, relational, streams, workloads)]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


def test_names_are_unique_and_sql_parses(con):
    names = [n for r in REGISTRIES for n in r.queries]
    assert len(names) == len(set(names))
    for r in REGISTRIES:
        for text in r.sql.values():
            con.execute(f"explain {text}")


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, sf, con, name):
    registry = next(r for r in REGISTRIES if name in r.queries)
    df = registry.queries[name](spark, sf)
    cur = con.execute(registry.sql[name])
    at = [[c[0] for c in cur.description].index(c) for c in df.columns]
    want = sorted(repr(tuple(float(r[i]) if isinstance(r[i], (int, float)) else r[i] for i in at)) for r in cur.fetchall())
    got = sorted(repr(tuple(float(v) if isinstance(v, (int, float)) else v for v in r)) for r in df.collect())
    assert got == want
