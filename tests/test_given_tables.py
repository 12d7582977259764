"""Queries whose job stands on a given table: they equal their SQL on it, and cannot run without it."""

import duckdb
import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from slicegraph.operators import graphs
from slicegraph.queries import methods, relational, workloads

QUERIES = {k: v for m in (methods, relational, workloads) for k, v in m.R.queries.items()}
SQL = {k: v for m in (methods, relational, workloads) for k, v in m.R.sql.items()}


def needs_a_table(spark, tmp_path, name):
    with pytest.raises(AnalysisException):
        QUERIES[name](spark, f"file://{tmp_path}").collect()


def equals_sql(spark, sf, name):
    c = duckdb.connect()
    for t in ("supplier", "customer", "part", "orders", "lineitem", "nation"):
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    cur, df = c.execute(SQL[name]), QUERIES[name](spark, sf)
    at = [[d[0] for d in cur.description].index(n) for n in df.columns]
    got = sorted(map(tuple, df.collect()))
    assert got and got == sorted(tuple(r[i] for i in at) for r in cur.fetchall())


def test_cost_rounds(spark, sf, tmp_path):
    needs_a_table(spark, tmp_path, "cost_rounds")
    equals_sql(spark, sf, "cost_rounds")


def test_cte_recursive(spark, sf, tmp_path):
    needs_a_table(spark, tmp_path, "cte_recursive")
    equals_sql(spark, sf, "cte_recursive")


def test_delayed_sgd(spark, sf, tmp_path):
    needs_a_table(spark, tmp_path, "delayed_sgd")
    equals_sql(spark, sf, "delayed_sgd")


def test_edge_generator(spark, sf, tmp_path):
    needs_a_table(spark, tmp_path, "edge_generator")
    rows = QUERIES["edge_generator"](spark, sf).collect()
    lines = {r.l_partkey: r["count"] for r in spark.read.parquet(f"{sf}/lineitem.parquet").groupBy("l_partkey").count().collect()}
    assert {r.l_partkey: r.n_lines for r in rows} == lines and len(rows) == len(lines)
    got = {r.l_partkey: r.n_drawn for r in rows}
    assert sum(got.values()) == sum(lines.values()) and set(lines) == set(range(max(lines) + 1))
    low = sorted(got)[: len(got) // 4]
    assert sum(got[v] for v in low) > 0.45 * sum(got.values())  # half of a square law lies below a quarter


def test_graph_skewed(spark, sf, tmp_path):
    needs_a_table(spark, tmp_path, "graph_skewed")
    equals_sql(spark, sf, "graph_skewed")


def test_graph_toy(spark, sf, tmp_path):
    needs_a_table(spark, tmp_path, "graph_toy")
    equals_sql(spark, sf, "graph_toy")


def test_graph_self_loops(spark, sf, tmp_path):
    needs_a_table(spark, tmp_path, "graph_self_loops")
    equals_sql(spark, sf, "graph_self_loops")


def test_execution_trace(spark, sf, tmp_path):
    needs_a_table(spark, tmp_path, "execution_trace")
    near = {}
    for r in graphs.trade(spark, sf).where(F.col("src") != F.col("dst")).collect():
        near.setdefault(r.dst, set()).add(r.src)
    want = {}
    for v in range(4):
        one = near[v] | {v}
        two = one.union(*(near.get(u, set()) for u in one))
        steps = {("hybrid", 1, "block pushed"): sum(len(near.get(u, set())) for u in one), ("hybrid", 3, "merged"): len(one), ("pull", 1, "features fetched"): len(two)}
        steps[("hybrid", 2, "partials")] = 4 * (steps[("hybrid", 1, "block pushed")] + len(one))
        steps |= {("hybrid", 5, "embeddings"): 1, ("pull", 2, "embeddings"): 1}
        want |= {(*k, v): n for k, n in steps.items()}
    assert {(r.strategy, r.step, r.what, r.machine): r.n_rows for r in QUERIES["execution_trace"](spark, sf).collect()} == want
