"""Graphs on the given tables and helpers around them."""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from slicegraph.plans.shared import discard, materialise
from slicegraph.sources.tables import table

# The toy graph of the fixtures.
TOY_EDGES = [(2, 1), (3, 1), (4, 1), (5, 2), (6, 2), (1, 3), (5, 3), (6, 4), (7, 4), (2, 5), (3, 6), (4, 7)]


def toy(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """(edges, features) of the toy graph; a node's features are (v, v * v mod 5, v mod 3, 1)."""
    nodes = spark.range(1, 8).select(F.col("id").alias("node"), F.array(*[x.cast("double") for x in (F.col("id"), F.col("id") * F.col("id") % 5, F.col("id") % 3, F.lit(1))]).alias("x"))
    return spark.createDataFrame(TOY_EDGES, "src long, dst long"), nodes


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct (supplier's nation, customer's nation) of all lines: a graph of a few nodes."""
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey"]).join(table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]), F.col("l_suppkey") == F.col("s_suppkey"))
    orders = table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]).join(table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]), F.col("o_custkey") == F.col("c_custkey"))
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("s_nationkey").cast("long").alias("src"), F.col("c_nationkey").cast("long").alias("dst")).distinct()


TRADE_SQL = "select distinct cast(s_nationkey as bigint) as src, cast(c_nationkey as bigint) as dst from lineitem join supplier on l_suppkey = s_suppkey join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey"


def both_ways(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.inline(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))))


def bought_together(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst), src < dst: two parts of one order, once for every order that holds both.  Lines are exchanged once."""
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"]).repartition("l_orderkey").distinct()
    other = lines.select("l_orderkey", F.col("l_partkey").alias("dst"))
    return lines.join(other, "l_orderkey").select(F.col("l_partkey").alias("src"), "dst").where("src < dst")


def co_purchase(spark: SparkSession, sf_dir: str, kept: bool = False) -> DataFrame:
    """Parts bought in one order, both directions, distinct; ``kept`` writes every pair once, for plans that read the edges again."""
    # A pair is exchanged once; its two directions are made after.
    pairs = bought_together(spark, sf_dir).distinct()
    return both_ways(materialise(pairs, "pairs") if kept else pairs)


CO_PURCHASE_SQL = "select distinct a.l_partkey as src, b.l_partkey as dst from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey where a.l_partkey <> b.l_partkey"


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bipartite order-part graph, both directions; order ids follow the part ids."""
    shift = table(spark, sf_dir, "part", ["p_partkey"]).agg(F.count("*").alias("shift"))
    pairs = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"]).distinct().crossJoin(F.broadcast(shift)).select((F.col("l_orderkey") + F.col("shift")).alias("src"), F.col("l_partkey").alias("dst"))
    return pairs.union(pairs.select("dst", "src"))


ORDER_PART_SQL = "select distinct l_orderkey + (select count(*) from part) as src, l_partkey as dst from lineitem union select distinct l_partkey, l_orderkey + (select count(*) from part) from lineitem"


def customer_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct (customer, part) pairs."""
    orders = table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"])
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst")).distinct()


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct (page, link target as text)."""
    hrefs = F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))
    return table(spark, sf_dir, "pages", ["page_id", "html"]).select(F.col("page_id").alias("src"), F.explode(hrefs).alias("target")).distinct()


def skewed(spark: SparkSession, nodes: int, edges: int, power: float = 2.0, seed: int = 42) -> DataFrame:
    """Edges with power-law targets, from a hash of the row number."""
    u = F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    return spark.range(edges).select(F.pmod(F.xxhash64("id", F.lit(seed + 1)), F.lit(nodes)).alias("src"), F.floor(F.lit(nodes) * F.pow(u, F.lit(power))).cast("long").alias("dst"))


def skewed_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A power-law target among the parts for every line, from a mix of its keys; the line's part is the source."""
    n = table(spark, sf_dir, "part", ["p_partkey"]).agg((F.max("p_partkey") + 1).alias("n"))
    mixed = F.pmod(F.pmod(F.col("l_orderkey"), F.lit(1_000_003)) * 2_654_435_761 + F.col("l_linenumber") * 40_503, F.lit(1 << 30))
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber"]).crossJoin(F.broadcast(n))
    u = mixed / F.lit(float(1 << 30))
    return lines.select(F.col("l_partkey").alias("src"), F.floor(F.col("n") * u * u).cast("long").alias("dst"))


_MIXED_SQL = "(((l_orderkey % 1000003) * 2654435761 + l_linenumber * 40503) % 1073741824) / 1073741824.0::double"
SKEWED_SQL = f"select src, cast(floor(n * u * u) as bigint) as dst from (select l_partkey as src, {_MIXED_SQL} as u from lineitem), (select max(p_partkey) + 1 as n from part)"


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src user, dst event type number, ts), from the event table."""
    kinds = F.pmod(F.crc32(F.col("event_type").cast("binary")), F.lit(1000))
    return table(spark, sf_dir, "events").select(F.col("user_id").alias("src"), kinds.alias("dst"), F.col("ts").cast("timestamp").alias("ts"))


def shared_rare_words(spark: SparkSession, sf_dir: str, most: int = 5) -> DataFrame:
    """Document graph: both directions between documents that share a word found in 2 to ``most`` of them, and a ring inside each source."""
    docs = table(spark, sf_dir, "documents", ["doc_id", "text", "source"])
    words = docs.select("doc_id", F.explode(F.array_distinct(F.split("text", r"\s+"))).alias("word"))
    # Counted first: no list of a common word's documents is ever built.
    rare = words.groupBy("word").agg(F.count("*").alias("n")).where(F.col("n").between(2, most)).select("word")
    lists = words.join(rare, "word").groupBy("word").agg(F.collect_list("doc_id").alias("ids"))
    pairs = lists.select(F.explode("ids").alias("src"), "ids").select("src", F.explode("ids").alias("dst")).where("src != dst")
    # A source is walked in ranges of ids, whose ends are linked after, so that a big source is many tasks.
    cut = docs.select("source", "doc_id", F.floor(F.col("doc_id") / (1 << 16)).alias("span"))
    after = F.lead("doc_id").over(Window.partitionBy("source", "span").orderBy("doc_id"))
    ends = cut.groupBy("source", "span").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high"))
    across = ends.select(F.col("high").alias("src"), F.lead("low").over(Window.partitionBy("source").orderBy("span")).alias("dst"))
    ring = cut.select(F.col("doc_id").alias("src"), after.alias("dst")).union(across).where("dst is not null")
    return pairs.union(ring).union(ring.select("dst", "src")).distinct()


def degree(edges: DataFrame) -> DataFrame:
    """(node, indeg, outdeg) of every node with an edge."""
    ends = edges.select(F.col("dst").alias("node"), F.lit(1).alias("i"), F.lit(0).alias("o")).union(edges.select("src", F.lit(0), F.lit(1)))
    return ends.groupBy("node").agg(F.sum("i").alias("indeg"), F.sum("o").alias("outdeg"))


def symmetrise(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst").union(edges.select("dst", "src")).distinct()


def self_loops(edges: DataFrame) -> DataFrame:
    """Edges with one loop at every node."""
    nodes = edges.select(F.col("src").alias("v")).union(edges.select("dst")).distinct()
    return edges.select("src", "dst").where("src != dst").union(nodes.select("v", "v"))


#: Edges that a task of :func:`triangles` holds on average, edges that are packed at once, wedges that are tested at once.
TASK_EDGES, PACKED_EDGES, WEDGES = 2_000_000, 1_000_000, 2_000_000


def triangles(edges: DataFrame, most: int = TASK_EDGES) -> DataFrame:
    """Triangles at their least node, of the undirected simple graph: (a, n_triangles).

    A hash gives every node a colour, and edges are packed into blocks by the colours of their ends.  A task gets the blocks among
    three colours and counts the triangles that have just these: a triangle falls to one task, and no wedge leaves the task that opens it.
    Blocks go out for the tasks of one least colour at a time, whose counts are written before the next.
    """
    up = materialise(edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).where("a != b").distinct(), "up")
    n = up.count()
    colours = max(min(4, 1 + n // 100_000), math.ceil(math.sqrt(6 * n / most)))
    colour = lambda c: F.pmod(F.xxhash64(c), F.lit(colours)).cast("int")
    blocks = materialise(up.select("a", "b", colour("a").alias("ca"), colour("b").alias("cb")).mapInArrow(_pack, "x int, y int, u binary, v binary"), "blocks")
    discard(up)
    dealt = blocks.select("*", F.explode(F.sequence(F.lit(0), F.lit(colours - 1))).alias("c")).select("x", "y", "u", "v", F.array_sort(F.array("x", "y", "c")).alias("t"))
    counts = []
    for least in range(colours):
        own = dealt.where(F.get("t", F.lit(0)) == least).select((F.get("t", F.lit(1)) * colours + F.get("t", F.lit(2))).alias("task"), F.aggregate("t", F.lit(0), lambda s, c: s + c).alias("total"), "x", "y", "u", "v")
        found = own.repartition("task").sortWithinPartitions("task").mapInArrow(_closed, "a long, n long")
        counts.append(materialise(found.groupBy("a").agg(F.sum("n").alias("n")), "triangles"))
    discard(blocks)
    return reduce(DataFrame.union, counts).groupBy("a").agg(F.sum("n").alias("n_triangles"))


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (a, b) with their ends' colours, as a row of two packed columns for each pair of colours; ends of the lesser colour first."""

    def blocks(rows: list) -> pa.RecordBatch:
        a, b, ca, cb = (np.concatenate(c) for c in zip(*rows, strict=True))
        turned = ca > cb
        u, v, x, y = np.where(turned, b, a), np.where(turned, a, b), np.minimum(ca, cb), np.maximum(ca, cb)
        order = np.lexsort((v, u, y, x))
        u, v, x, y = u[order], v[order], x[order], y[order]
        at = np.flatnonzero(np.concatenate(([True], (x[1:] != x[:-1]) | (y[1:] != y[:-1]))))
        cuts = list(zip(at, [*at[1:], len(x)], strict=True))
        # Ends in order differ by little, which the codecs of files and shuffles shorten.
        return pa.RecordBatch.from_arrays([pa.array(x[at]), pa.array(y[at]), pa.array([np.diff(u[i:j], prepend=0).tobytes() for i, j in cuts], pa.binary()), pa.array([v[i:j].tobytes() for i, j in cuts], pa.binary())], ["x", "y", "u", "v"])

    held, size = [], 0
    for batch in batches:
        held.append([c.to_numpy() for c in batch.columns])
        size += batch.num_rows
        if size >= PACKED_EDGES:
            yield blocks(held)
            held, size = [], 0
    if size:
        yield blocks(held)


def _closed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(a, n) of the triangles of each task's blocks whose colours sum up to the task's."""
    task, total, held = None, 0, []

    def told() -> pa.RecordBatch:
        nodes, n = closed_wedges(*(np.concatenate(c) for c in zip(*held, strict=True)), total)
        return pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(n, pa.int64())], ["a", "n"])

    for batch in batches:
        for key, own, x, y, u, v in zip(*(batch.column(i).to_pylist() for i in range(4)), batch.column(4), batch.column(5), strict=True):
            if key != task and held:
                yield told()
                held = []
            task, total = key, own
            u, v = np.cumsum(np.frombuffer(u.as_buffer(), np.int64)), np.frombuffer(v.as_buffer(), np.int64).copy()
            held.append((u, v, np.full(len(u), x, np.int32), np.full(len(u), y, np.int32)))
    if held:
        yield told()


def closed_wedges(u: np.ndarray, v: np.ndarray, cu: np.ndarray, cv: np.ndarray, total: int) -> tuple[np.ndarray, np.ndarray]:
    """(least node, number) of the triangles among distinct edges (u, v) whose nodes' colours sum up to ``total``.

    Wedges open at the end of least degree, so no node opens more than the square root of twice the edges allows, hubs included.
    """
    m = len(u)
    nodes, ids = np.unique(np.concatenate((u, v)), return_inverse=True)
    n, colour = len(nodes), np.zeros(len(nodes), np.int64)
    colour[ids[:m]], colour[ids[m:]] = cu, cv
    order = np.argsort(np.bincount(ids, minlength=n), kind="stable")
    rank = np.empty(n, np.int64)
    rank[order] = np.arange(n)
    x, y = rank[ids[:m]], rank[ids[m:]]
    edge = np.sort(np.minimum(x, y) * n + np.maximum(x, y))
    low, high = edge // n, edge % n
    # An edge's wedges are those with the edges after it that open at the same node.
    wedges = np.cumsum(np.bincount(low, minlength=n))[low] - np.arange(m) - 1
    upto, out = np.concatenate(([0], np.cumsum(wedges))), np.zeros(n, np.int64)
    # Most wedges are open: a table of hashes tells so for nearly all of them.
    bits = max(10, int(8 * m).bit_length())
    place = lambda k: (k.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - bits)
    table = np.zeros(1 << bits, bool)
    table[place(edge)] = True
    i = 0
    while i < m:
        j = max(i + 1, int(np.searchsorted(upto, upto[i] + WEDGES, "right")) - 1)
        of = np.repeat(np.arange(i, j), wedges[i:j])
        other = np.arange(upto[i], upto[j]) - upto[of] + of + 1
        closing = high[of] * n + high[other]
        maybe = np.flatnonzero(table[place(closing)])
        closing = closing[maybe]
        maybe = maybe[edge[np.minimum(np.searchsorted(edge, closing), m - 1)] == closing]
        three = order[np.stack((low[of[maybe]], high[of[maybe]], high[other[maybe]]))]
        out += np.bincount(three.min(axis=0)[colour[three].sum(axis=0) == total], minlength=n)
        i = j
    some = np.flatnonzero(out)
    return nodes[some], out[some]


def components(edges: DataFrame, most: int = 50) -> DataFrame:
    """(node, component) by spreading the least label and jumping along it; each round is a written table."""
    both = materialise(symmetrise(edges), "sym")
    labels = both.select(F.col("src").alias("node"), F.col("src").alias("label")).distinct()
    for _ in range(most):
        heard = both.join(labels, both.dst == labels.node).groupBy("src").agg(F.min("label").alias("heard"))
        moved = labels.join(heard, labels.node == heard.src).select("node", "label", F.least("label", "heard").alias("low"))
        jump = labels.select(F.col("node").alias("low"), F.col("label").alias("jumped"))
        moved = materialise(moved.join(jump, "low").select("node", F.least("low", "jumped").alias("new"), "label"), "labels")
        labels = moved.select("node", F.col("new").alias("label"))
        if moved.where("new != label").isEmpty():
            break
    return labels.withColumnRenamed("label", "component")
