"""Near-duplicate documents by MinHash."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicegraph.llm import near
from slicegraph.plans.shared import discard, materialise


def _told(docs: DataFrame, k: int, percent: int, bands: int, per_band: int) -> DataFrame:
    """(doc_id, content, row, n_shingles, component) per row of ``docs``, written; ``content`` is a hash of the text, ``component`` the least row reachable."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("content"), F.monotonically_increasing_id().alias("id"), "text")
    items = materialise(near.signatures(rows, "text", k, bands, per_band, True), "signatures")

    def sets_of(ids: DataFrame) -> DataFrame:
        at = F.coalesce("doc_id", F.lit(-(2**63))).alias("doc_id")
        wanted = materialise(items.join(near.sized(ids), "id", "left_semi").select("id", at, "content", "fp1", "fp2"), "wanted")
        texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("content"), "text").select(at, "content", "text")
        texts = texts.join(near.sized(wanted.select("doc_id", "content").distinct()), ["doc_id", "content"], "left_semi").select("text")
        return near.shingles(texts, "text", k, True).join(near.sized(wanted.select("id", "fp1", "fp2")), ["fp1", "fp2"]).select("id", "hashes")

    linked = near.link(items, sets_of, percent, bands * per_band)
    base = items.select("doc_id", "content", F.col("id").alias("row"), "n", "fp1", "fp2")
    told = base.join(linked.select("fp1", "fp2", "n", "component"), ["fp1", "fp2", "n"], "left").withColumn("component", F.coalesce("component", "row"))
    out = materialise(told.select("doc_id", "content", "row", F.col("n").alias("n_shingles"), "component"), "told")
    discard(items)
    return out


def _with_first(told: DataFrame) -> DataFrame:
    """``told`` with ``first``: the row of each component that is kept."""
    first = told.groupBy("component").agg(F.min(F.struct(F.coalesce("doc_id", F.lit(2**63 - 1)).alias("at"), "row", "doc_id")).alias("first"))
    return told.join(first, "component")


def classes(docs: DataFrame, k: int = 5, percent: int = 80, bands: int = 30, per_band: int = 5) -> DataFrame:
    """A row per row of ``docs(doc_id, text)``: (doc_id, row, n_shingles, component_id, kept).

    Words are lower-cased (A-Z); a set holds distinct ``k``-word shingles, or the whole text where it has fewer words.
    Sets with 100 * common >= percent * united are linked; ``component_id`` is the least id reachable.  Null and
    word-less texts have an empty set and stay alone.  Rows that repeat an id stay apart and are linked by their texts;
    of rows with the kept id the first is kept.  A null id is kept only if its whole component has none.
    """
    out = _with_first(_told(docs, k, percent, bands, per_band))
    return out.select("doc_id", "row", "n_shingles", F.col("first.doc_id").alias("component_id"), (F.col("row") == F.col("first.row")).alias("kept"))


def deduplicate(docs: DataFrame, k: int = 5, percent: int = 80, bands: int = 30, per_band: int = 5) -> DataFrame:
    """``docs`` with one row of each class of :func:`classes` left, all columns kept; rows stay where they are read.

    Of a class the row with the least id and, of equal ids, the first stays.  ``docs`` is read twice and not written: what goes is told by
    id and a hash of the text, joined as narrow rows where there are few enough to broadcast.  Rows alike in both are the one case in which
    some of a key's rows stay; there the first is picked.
    """
    told = _with_first(_told(docs, k, percent, bands, per_band))
    per = told.groupBy("doc_id", "content").agg(F.count("*").alias("n"), F.count(F.when(F.col("row") == F.col("first.row"), 1)).alias("stay"))
    gone = materialise(per.where("stay < n").select(F.col("doc_id").alias("gone_id"), F.col("content").alias("gone_content"), (F.col("stay") > 0).alias("some")), "gone")
    held = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long").alias("at"), F.xxhash64("text").alias("content"))
    same = (F.col("content") == F.col("gone_content")) & F.col("at").eqNullSafe(F.col("gone_id"))
    out = held.join(near.sized(gone), same, "left_anti").select("doc.*")
    if gone.where("some").isEmpty():
        return out
    picked = held.join(near.sized(gone.where("some")), same, "left_semi").groupBy("at", "content").agg(F.min_by("doc", "row").alias("doc"))
    return out.union(picked.select("doc.*"))
