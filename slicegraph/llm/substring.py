"""Substring dedup on paragraphs: exact classes, MinHash banding, components, runs.

A paragraph is what blank lines enclose, or a line of it where it has several.  Paragraphs of so many words that a different set can
reach the threshold are banded by MinHash, verified on their sets and joined to components.  The sentences of a line that has several
are units too, matched by equal text alone: they let a run begin and end inside a paragraph.  Units with equal shingles are one class.
In every document, repeated units that stand together form a run; runs of ``least_run`` words or more are reported, and all but a
class's first occurrence are removable.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slicegraph.llm import near
from slicegraph.llm import text as tx
from slicegraph.plans.shared import discard, materialise


def tune(percent: int, per_band: int = 3, recall: float = 0.99995) -> int:
    """The fewest bands that find a pair at the threshold with probability ``recall``."""
    return int(np.ceil(np.log(1 - recall) / np.log(1 - (percent / 100) ** per_band)))


def least_banded(k: int, percent: int) -> int:
    """The fewest words with which a unit can be linked to a different one: n shingles of n + 1 must reach the threshold."""
    return k - 1 + -(-percent // (100 - percent)) if percent < 100 else 2**31 - 1


def _units(data: np.ndarray, offsets: np.ndarray, begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word ranges [first, stop) of sentences, of lines with several of them and of paragraphs with several lines, whether a range is whole lines, and each word's document."""
    doc = np.searchsorted(offsets, begin, "right") - 1
    feeds = np.cumsum(np.concatenate(([0], (data == 10).astype(np.int64))))
    new_line = np.ones(len(begin), bool)
    new_line[1:] = (doc[1:] != doc[:-1]) | (feeds[begin[1:]] != feeds[end[:-1]])
    new_paragraph = new_line.copy()
    new_paragraph[1:] = (doc[1:] != doc[:-1]) | (feeds[begin[1:]] - feeds[end[:-1]] > 1)
    closed = np.isin(data[end - 1], np.frombuffer(b".!?", np.uint8))
    new_sentence = new_line.copy()
    new_sentence[1:] |= closed[:-1]
    inner = np.flatnonzero(new_sentence)
    first, stop = [inner], [np.append(inner[1:], len(begin))]
    for new in (new_line, new_paragraph):
        outer = np.flatnonzero(new)
        until = np.append(outer[1:], len(begin))
        several = np.searchsorted(inner, until) - np.searchsorted(inner, outer) > 1
        first.append(outer[several])
        stop.append(until[several])
        inner = outer
    first, stop = np.concatenate(first), np.concatenate(stop)
    return first, stop, new_line[first] & np.append(new_line, True)[stop], doc


def _cut(docs: DataFrame, k: int, bands: int, per_band: int, unit_words: int, band_words: int) -> DataFrame:
    """Units: doc_id, row, first, words, start, end (code points), n, fp1, fp2, keys and the sketch.

    Of the units of a batch that have the same shingles the first alone has keys and a sketch, so a very common line brings few.
    """
    hasher, sketched = tx.MinHash(bands, per_band), near.sketch_columns(bands * per_band, near.PARITY)
    minhash_words = len(sketched) - near.PARITY // 64
    fields = [("doc_id", pa.int64()), ("row", pa.int64()), ("first", pa.int32()), ("words", pa.int32()), ("start", pa.int32()), ("end", pa.int32()), ("n", pa.int64()), ("fp1", pa.int64()), ("fp2", pa.int64()), ("keys", pa.list_(pa.int64())), *((c, pa.int64()) for c in sketched)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in tx.pieces(whole, "text"):
                data, offsets = tx.raw(batch.column(2))
                begin, end = tx.spans(data, offsets)
                if not len(begin):
                    continue
                h = tx.hash_spans(data, begin, end, True)
                grams = tx.windows(h, k)
                first, stop, lines, doc = _units(data, offsets, begin, end)
                keep = stop - first >= max(unit_words, k)
                first, stop, lines = first[keep], stop[keep], lines[keep]
                if not len(first):
                    continue
                sums = []
                for g in (grams, tx.mix(grams ^ np.uint64(0x9E3779B97F4A7C15))):
                    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(g, dtype=np.uint64)))
                    sums.append((total[stop - k + 1] - total[first]).view(np.int64))
                n = (stop - first - k + 1).astype(np.int64)
                long = np.flatnonzero(lines & (stop - first >= band_words))
                order = np.lexsort([x[long] for x in sums])
                fresh = np.ones(len(long), bool)
                fresh[1:] = np.any([x[long[order[1:]]] != x[long[order[:-1]]] for x in sums], axis=0)
                long = np.sort(long[order[fresh]])
                counts, sketch = np.zeros(len(first), np.int64), np.zeros((len(sketched), len(first)), np.int64)
                flat = np.zeros(0, np.int64)
                if len(long):
                    starts = np.cumsum(n[long]) - n[long]
                    held, n[long] = tx.distinct(grams[np.repeat(first[long] - starts, n[long]) + np.arange(n[long].sum())], starts)
                    minima = hasher.signatures(held, np.cumsum(n[long]) - n[long])
                    flat, counts[long] = hasher.keys(minima).reshape(-1), bands
                    sketch[:minhash_words, long], sketch[minhash_words:, long] = hasher.bits(minima)[:minhash_words], tx.parities_of(held, n[long], bits=near.PARITY).T
                keys = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(counts))), pa.int32()), pa.array(flat, pa.int64()))
                points = np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))
                d = doc[first]
                zero = points[offsets[d]]
                in_doc = np.searchsorted(begin, offsets)[d]
                columns = [
                    batch.column(0).take(pa.array(d)), batch.column(1).take(pa.array(d)), (first - in_doc).astype(np.int32), (stop - first).astype(np.int32),
                    (points[begin[first]] - zero).astype(np.int32), (points[end[stop - 1]] - zero).astype(np.int32), n, *sums, keys, *sketch,
                ]
                yield pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, t) for c, (_, t) in zip(columns, fields, strict=True)], [n for n, _ in fields])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row"), "text")
    return rows.mapInArrow(run, "doc_id long, row long, first int, words int, start int, end int, n long, fp1 long, fp2 long, keys array<long>, " + ", ".join(f"{c} long" for c in sketched))


def repeats(docs: DataFrame, k: int = 5, percent: int = 80, per_band: int = 3, unit_words: int = 6, least_run: int = 16, gap: int = 12) -> DataFrame:
    """Runs of repeated text in ``docs(doc_id, text)``: (doc_id, start, end, n_words, n_units, removable, first_doc_id).

    ``start`` and ``end`` are code points.  Only what stands in two rows or more counts as repeated.  ``removable`` is whether any of its
    units has an earlier occurrence (by doc_id, then place); ``first_doc_id`` is the least document that holds one of them.
    Units of under ``unit_words`` words join no class but may stand inside a run (``gap`` words at most).  Null and
    empty texts have no units; rows that repeat an id are told apart; an empty table gives no rows.
    """
    bands, band_words, key = tune(percent, per_band), least_banded(k, percent), ["fp1", "fp2"]
    units = materialise(_cut(docs, k, bands, per_band, unit_words, band_words), "units")
    seen = units.groupBy(*key).agg(F.min("row").alias("low"), F.max("row").alias("high"))
    exact = materialise(seen.where("low != high").select(*key), "exact")
    lines = units.where(F.size("keys") > 0).withColumn("id", F.xxhash64(*key))

    def sets_of(ids: DataFrame) -> DataFrame:
        holders = lines.join(near.sized(ids), "id", "left_semi").select("id", "n", *key, F.coalesce("doc_id", F.lit(-(2**63))).alias("doc_id"))
        wanted = materialise(holders.groupBy("id", "n", *key).agg(F.min("doc_id").alias("doc_id")), "wanted")
        texts = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("doc_id"), "text").join(near.sized(wanted.select("doc_id").distinct()), "doc_id", "left_semi")
        sets = _line_sets(texts, k, unit_words, band_words)
        return sets.join(near.sized(wanted.select("id", "n", "fp1", "fp2")), ["fp1", "fp2", "n"]).select("id", "hashes").dropDuplicates(["id"])

    linked = near.link_classes(lines.select("id", "n", "keys", *near.sketch_columns(bands * per_band, near.PARITY)), sets_of, percent, bands * per_band)
    repeated = exact.withColumn("component", F.xxhash64(*key))
    if linked is not None:
        alike = materialise(lines.select("id", *key).join(near.sized(linked), "id").select(*key, "component").distinct(), "alike")
        discard(linked)
        repeated = exact.join(alike, key, "full").withColumn("component", F.coalesce("component", F.xxhash64(*key)))
    repeated = materialise(repeated, "repeated")
    # What stands once is left behind here, by one number a class, so that units stay in place where these are few enough to broadcast.
    hashed = near.sized(repeated.select(F.xxhash64(*key).alias("hash")).distinct())
    found = units.select("doc_id", "row", "first", "words", "start", "end", *key, F.xxhash64(*key).alias("hash")).join(hashed, "hash", "left_semi").drop("hash")
    marked = materialise(found.join(near.sized(repeated), key).drop(*key), "marked")
    occurrence = F.struct(F.coalesce("doc_id", F.lit(2**63 - 1)).alias("at"), "row", "first")
    groups = materialise(marked.groupBy("component").agg(F.min(occurrence).alias("earliest"), F.min("row").alias("low"), F.max("row").alias("high")).where("low != high").select("component", "earliest"), "groups")
    discard(units, exact, repeated, None if linked is None else alike)
    marked = marked.join(near.sized(groups), "component")
    place = Window.partitionBy("row").orderBy("first", "words")
    reached = F.max(F.col("first") + F.col("words")).over(place.rowsBetween(Window.unboundedPreceding, -1))
    opened = marked.withColumn("fresh", (reached.isNull() | (F.col("first") > reached + gap)).cast("int"))
    opened = opened.withColumn("run", F.sum("fresh").over(place))
    runs = opened.groupBy("row", "run").agg(
        F.first("doc_id").alias("doc_id"), F.min("start").alias("start"), F.max("end").alias("end"), F.min("first").alias("a"), F.max(F.col("first") + F.col("words")).alias("b"), F.count("*").alias("n_units"),
        F.max((F.col("earliest.row") != F.col("row")) | (F.col("earliest.first") != F.col("first"))).alias("removable"), F.min("earliest.at").alias("least"),
    )
    runs = runs.withColumn("n_words", (F.col("b") - F.col("a")).cast("long")).where(F.col("n_words") >= least_run)
    return runs.select("doc_id", "start", "end", "n_words", "n_units", "removable", F.when(F.col("least") < 2**63 - 1, F.col("least")).alias("first_doc_id"))


def _line_sets(texts: DataFrame, k: int, unit_words: int, band_words: int) -> DataFrame:
    """(fp1, fp2, n, hashes) of the units that are banded."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in tx.pieces(whole, "text"):
                data, offsets = tx.raw(batch.column(batch.schema.names.index("text")))
                begin, end = tx.spans(data, offsets)
                if not len(begin):
                    continue
                grams = tx.windows(tx.hash_spans(data, begin, end, True), k)
                other = tx.mix(grams ^ np.uint64(0x9E3779B97F4A7C15))
                first, stop, lines, _ = _units(data, offsets, begin, end)
                long = lines & (stop - first >= max(unit_words, k, band_words))
                cuts = [(grams[a : b - k + 1], other[a : b - k + 1]) for a, b in zip(first[long].tolist(), stop[long].tolist(), strict=True)]
                sets = [np.unique(g) for g, _ in cuts]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([int(g.sum(dtype=np.uint64).view(np.int64)) for g, _ in cuts], pa.int64()), pa.array([int(o.sum(dtype=np.uint64).view(np.int64)) for _, o in cuts], pa.int64()), pa.array([len(u) for u in sets], pa.int64()), pa.array([u.tobytes() for u in sets], pa.binary())],
                    ["fp1", "fp2", "n", "hashes"],
                )

    return texts.select("text").mapInArrow(run, "fp1 long, fp2 long, n long, hashes binary")
