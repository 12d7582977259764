"""Accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slicegraph.plans.shared import materialise


def accuracy(pred: DataFrame) -> DataFrame:
    """(n_rows, n_right) of ``pred(y, pred)``."""
    return pred.agg(F.count("*").alias("n_rows"), F.sum((F.col("y") == F.col("pred")).cast("long")).alias("n_right"))


def auc(scores: DataFrame, ranges: int = 256) -> DataFrame:
    """(n_pos, n_neg, rank_sum, auc) of ``scores(y, score)`` by rank sums with mid-ranks for ties.

    Scores are grouped first; ranks come from running sums over distinct scores inside ``ranges`` ranges of them, offset by the ranges' counts.
    """
    groups = materialise(scores.groupBy("score").agg(F.sum(F.col("y").cast("long")).alias("pos"), F.count("*").alias("n")), "scores")
    cuts = sorted(set(groups.select(F.col("score").cast("double").alias("score")).approxQuantile("score", [i / ranges for i in range(1, ranges)], 0.001)))
    span = F.size(F.filter(F.array(*map(F.lit, cuts)), lambda c: c <= F.col("score"))) if cuts else F.lit(0)
    groups = groups.withColumn("span", span)
    to_here = lambda *by: F.coalesce(F.sum("n").over((Window.partitionBy(*by[:1]) if by[1:] else Window).orderBy(by[-1]).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    ahead = groups.groupBy("span").agg(F.sum("n").alias("n")).select("span", to_here("span").alias("ahead"))
    ranked = groups.join(F.broadcast(ahead), "span").withColumn("mid", F.col("ahead") + to_here("span", "score") + (F.col("n") + 1) / 2.0)
    out = ranked.agg(F.sum("pos").alias("n_pos"), F.sum(F.col("n") - F.col("pos")).alias("n_neg"), F.sum(F.col("pos") * F.col("mid")).alias("rank_sum"))
    return out.withColumn("auc", (F.col("rank_sum") - F.col("n_pos") * (F.col("n_pos") + 1) / 2.0) / (F.col("n_pos") * F.col("n_neg")))


def hits_at(scores: DataFrame, k: int) -> DataFrame:
    """Share of positives whose score beats all but fewer than ``k`` negatives."""
    cut = scores.where("y = 0").orderBy(F.desc("score")).limit(k).agg(F.min("score").alias("cut"), F.count("*").alias("m"))
    beats = F.when(F.col("m") < k, True).otherwise(F.col("score") > F.col("cut"))
    return scores.where("y = 1").crossJoin(F.broadcast(cut)).agg(F.count("*").alias("n_pos"), F.sum(beats.cast("long")).alias("n_hits"))


def reached(curve: DataFrame, by: str, target: float) -> DataFrame:
    """(``by``, epoch, seconds) of the first epoch of ``curve(by, epoch, accuracy, seconds)`` at ``target`` or above; null where a run never gets there."""
    there = F.col("accuracy") >= target
    return curve.groupBy(by).agg(F.min(F.when(there, F.col("epoch"))).alias("epoch"), F.min(F.when(there, F.col("seconds"))).alias("seconds"))
