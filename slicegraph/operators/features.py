"""Feature vectors: from tables, resized, generated; planted labels."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slicegraph.functions.hashing import dyadic
from slicegraph.sources.tables import table


def part_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(node, x): each part takes the embedding of its id modulo their number, in multiples of 1/64."""
    vectors = table(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    count = vectors.agg(F.count("*").alias("n"))
    exact = F.transform("embedding", lambda v: F.floor(v.cast("double") * 64) / F.lit(64.0))
    parts = table(spark, sf_dir, "part", ["p_partkey"]).crossJoin(F.broadcast(count)).select(F.col("p_partkey").alias("node"), (F.col("p_partkey") % F.col("n")).alias("vec_id"))
    return parts.join(vectors.select("vec_id", exact.alias("x")), "vec_id").select("node", "x")


PART_FEATURES_SQL = "select p_partkey as node, unnest([floor(cast(v as double) * 64) / 64.0 for v in embedding]) as x, unnest(range(0, len(embedding))) as j from part join embeddings on vec_id = p_partkey % (select count(*) from embeddings)"


def resize_dims(feats: DataFrame, f: int) -> DataFrame:
    """``f`` dims by pruning or duplicating."""
    return feats.withColumn("x", F.transform(F.sequence(F.lit(0), F.lit(f - 1)), lambda j: F.element_at("x", (j % F.size("x")) + 1)))


def synthetic(nodes: DataFrame, f: int, seed: int = 0) -> DataFrame:
    """Hash-made features, multiples of 1/16, for graphs without any."""
    return nodes.select("node", F.transform(F.sequence(F.lit(0), F.lit(f - 1)), lambda j: dyadic(F.col("node") + seed, j)).alias("x"))


def planted_labels(nodes: DataFrame, ratio: float, classes: int = 4, seed: int = 0) -> DataFrame:
    """(node, y, split) for a hashed share ``ratio`` of the nodes: tenths 0-6 train, 7 valid, 8-9 test."""
    draw = F.pmod(F.xxhash64("node", F.lit(seed)), F.lit(10_000))
    tenth = F.pmod(F.xxhash64("node", F.lit(seed + 1)), F.lit(10))
    kept = nodes.where(draw < int(ratio * 10_000))
    return kept.select("node", F.pmod(F.xxhash64("node", F.lit(seed + 2)), F.lit(classes)).cast("int").alias("y"), split(tenth).alias("split"))


def split(tenth) -> F.Column:
    return F.when(tenth < 7, "train").when(tenth < 8, "valid").otherwise("test")


def text_features(spark: SparkSession, sf_dir: str, dims: int = 128) -> DataFrame:
    """(node, x) of documents: eight text statistics and hashed word shares."""
    docs = table(spark, sf_dir, "documents", ["doc_id", "text"])
    text, words = F.coalesce("text", F.lit("")), F.filter(F.split(F.coalesce("text", F.lit("")), r"\s+"), lambda w: w != "")
    n = F.greatest(F.length(text), F.lit(1)).cast("double")
    rate = lambda p: F.regexp_count(text, F.lit(p)) / n
    w = F.greatest(F.size(words), F.lit(1)).cast("double")
    stats = [F.log(n) / 10, F.log(w) / 8, rate("[#*$%&|]") * 10, rate("[A-Z]") * 4, rate("[0-9]") * 4, rate("!") * 10, F.size(F.array_distinct(words)) / w, rate("\n") * 10]
    base = docs.select(F.col("doc_id").alias("node"), F.array(*[s.cast("double") for s in stats]).alias("s"), words.alias("words"), w.alias("w"))
    buckets = base.select("node", "s", "w", F.explode_outer("words").alias("word")).groupBy("node", "s", "w", F.pmod(F.xxhash64("word"), F.lit(dims - 8)).alias("b")).agg((F.count("word") / F.col("w")).alias("share"))
    maps = buckets.groupBy("node", "s").agg(F.map_from_entries(F.collect_list(F.struct("b", "share"))).alias("m"))
    tail = F.transform(F.sequence(F.lit(0).cast("long"), F.lit(dims - 9).cast("long")), lambda j: F.coalesce(F.try_element_at("m", j), F.lit(0.0)))
    return maps.select("node", F.concat("s", tail).alias("x"))
