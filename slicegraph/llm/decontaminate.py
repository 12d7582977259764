"""Benchmark decontamination by greedy string tiling.

Texts become lower-case runs of letters and digits.  Rolling hashes of ``tile`` tokens join a document to the
items that share a seed; on each such pair the longest unmarked common runs are marked until none of ``tile``
tokens is left.  The share of the item under marks is its coverage, in whatever order its parts stand.
"""

from __future__ import annotations

import uuid
from collections import defaultdict
from collections.abc import Iterable, Iterator, Sequence
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slicegraph.llm import text as tx
from slicegraph.plans.shared import bound_batches

_SOLID = np.zeros(256, bool)
_SOLID[[*range(48, 58), *range(97, 123), *range(65, 91), *range(128, 256)]] = True


def tokens(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes of all texts and where each text's begin."""
    data, offsets = tx.raw(pc.utf8_lower(texts.fill_null("").cast(pa.large_string())))
    begin, end = tx.spans(data, offsets, _SOLID)
    return tx.hash_spans(data, begin, end, False), np.searchsorted(begin, offsets)


def tiles(item: np.ndarray, doc: np.ndarray, least: int, seeds: Iterable[tuple[int, int]]) -> list[tuple[int, int, int]]:
    """Greedy tiling: (start in item, start in doc, length), longest first, none overlapping on either side.

    ``seeds`` are the places (item, doc) where ``least`` tokens agree by hash; runs of them on a diagonal are the
    common runs.  A run that a mark cuts is tried again with what is left of it.
    """
    by_place: dict[int, list[int]] = defaultdict(list)
    for i, j in seeds:
        by_place[j].append(i)
    return _tiled(len(item), len(doc), least, sorted(by_place.items()))


def _tiled(item: int, doc: int, least: int, hits: list[tuple[int, Sequence[int]]]) -> list[tuple[int, int, int]]:
    """:func:`tiles` from (place in doc, places in item), ascending.

    Runs grow along the text: only those open at a place are held, so repetitive texts cost memory by their runs and not by their seeds.
    """
    runs, open_, last = [], {}, -2
    for j, places in hits:
        if j != last + 1:
            runs += [(-n - least, i - n, last - n) for i, n in open_.items()]
            open_ = {}
        grown = {i: open_.pop(i - 1, -1) + 1 for i in places}
        runs += [(-n - least, i - n, last - n) for i, n in open_.items()]
        open_, last = grown, j
    runs += [(-n - least, i - n, last - n) for i, n in open_.items()]
    heapify(runs)
    marked_item, marked_doc, out = np.zeros(item, bool), np.zeros(doc, bool), []
    while runs:
        n, i, j = heappop(runs)
        taken = marked_item[i : i - n] | marked_doc[j : j - n]
        if not taken.any():
            out.append((i, j, -n))
            marked_item[i : i - n] = marked_doc[j : j - n] = True
            continue
        free = np.flatnonzero(np.diff(np.concatenate(([True], taken, [True])).astype(np.int8)))
        for a, b in free.reshape(-1, 2).tolist():
            if b - a >= least:
                heappush(runs, (a - b, i + a, j + a))
    return out


class Items:
    """Benchmark items of ``tile`` tokens or more with their seeds."""

    def __init__(self, ids: list, texts: list[str | None], tile: int):
        h, at = tokens(pa.array(texts, pa.string()))
        self.ids, self.tile = ids, tile
        self.tokens = [h[a:b] for a, b in zip(at[:-1], at[1:], strict=True)]
        seeds: dict[int, dict[int, list[int]]] = defaultdict(lambda: defaultdict(list))
        for k, t in enumerate(self.tokens):
            for i, s in enumerate(tx.windows(t, tile).tolist()):
                seeds[s][k].append(i)
        self.seeds = {s: [(k, tuple(places)) for k, places in own.items()] for s, own in seeds.items()}
        self.keys = np.array(sorted(self.seeds), np.uint64)
        self.bloom = np.zeros(1 << 22, bool)
        self.bloom[self.keys >> np.uint64(42)] = True

    def tilings(self, h: np.ndarray, at: np.ndarray) -> Iterator[tuple[int, int, list[tuple[int, int, int]]]]:
        """(text, item, tiles) for the texts of a batch, one text after the other."""
        grams = tx.windows(h, self.tile)
        maybe = np.flatnonzero(self.bloom[grams >> np.uint64(42)])
        if not len(maybe) or not len(self.keys):
            return
        found = maybe[self.keys[np.minimum(np.searchsorted(self.keys, grams[maybe]), len(self.keys) - 1)] == grams[maybe]]
        text = np.searchsorted(at, found, "right") - 1
        inside = found + self.tile <= at[text + 1]
        found, text = found[inside], text[inside]
        for k in np.unique(text).tolist():
            hits: dict[int, list[tuple[int, Sequence[int]]]] = defaultdict(list)
            for place in found[text == k].tolist():
                for item, places in self.seeds[int(grams[place])]:
                    hits[item].append((place - int(at[k]), places))
            for item, own in hits.items():
                yield k, item, _tiled(len(self.tokens[item]), int(at[k + 1] - at[k]), self.tile, own)


_built: dict = {}


def _items(held: tuple) -> Items:
    """The index of a block, built once for as long as a worker works on that block."""
    name, broadcast = held
    if name not in _built:
        _built.clear()
        _built[name] = Items(*broadcast.value)
    return _built[name]


def blocks(benchmark: DataFrame, tile: int, block_chars: int) -> Iterator:
    """The items, as (name, broadcast), in blocks of about ``block_chars`` characters, each small enough to broadcast whatever the benchmark's size."""
    rows = benchmark.select("item_id", F.coalesce(F.col("text"), F.lit("")).alias("text"))
    total = rows.agg(F.sum(F.length("text")).alias("n")).first().n or 0
    n = max(1, -(-total // block_chars))
    for b in range(n):
        part = rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == b).collect()
        if part:
            yield uuid.uuid4().hex, benchmark.sparkSession.sparkContext.broadcast(([r.item_id for r in part], [r.text for r in part], tile))


def leaks(docs: DataFrame, benchmark: DataFrame, coverage: float = 0.5, tile: int = 5, block_chars: int = 4_000_000) -> DataFrame:
    """Pairs (doc_id, item_id, coverage, n_tiles, longest) in which at least ``coverage`` of the item's tokens is tiled.

    An item of fewer than ``tile`` tokens holds no tile and so matches nothing: a word or two stand in clean texts as well.  Null and
    token-less texts match nothing; rows that repeat, on either side, are reported each; empty tables give no rows.
    """

    def search(held):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            items = _items(held)
            for whole in batches:
                for batch in tx.pieces(whole, "text"):
                    h, at = tokens(batch.column(1))
                    ids, rows = batch.column(0).to_pylist(), []
                    for k, item, found in items.tilings(h, at):
                        share = sum(n for _, _, n in found) / len(items.tokens[item])
                        if share >= coverage:
                            rows.append((ids[k], items.ids[item], share, len(found), max(n for _, _, n in found)))
                    columns = list(zip(*rows, strict=True)) or [[]] * 5
                    types = (pa.int64(), pa.int64(), pa.float64(), pa.int32(), pa.int32())
                    yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, types, strict=True)], ["doc_id", "item_id", "coverage", "n_tiles", "longest"])

        return run

    bound_batches(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    schema = "doc_id long, item_id long, coverage double, n_tiles int, longest int"
    out = None
    for held in blocks(benchmark, tile, block_chars):
        found = rows.mapInArrow(search(held), schema)
        out = found if out is None else out.unionByName(found)
    return out if out is not None else docs.sparkSession.createDataFrame([], schema)


def decontaminate(docs: DataFrame, benchmark: DataFrame, coverage: float = 0.5, tile: int = 5, block_chars: int = 4_000_000) -> DataFrame:
    """``docs`` without the rows that :func:`leaks` reports; no shuffle, all columns kept.  Only texts go to Python, the rows stay where they are."""

    def clean(held):
        @F.arrow_udf("boolean")
        def test(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
            items = _items(held)
            for texts in batches:
                out = []
                for batch in tx.pieces(pa.RecordBatch.from_arrays([texts], ["text"]), "text"):
                    h, at = tokens(batch.column(0))
                    kept = np.ones(batch.num_rows, bool)
                    for k, item, found in items.tilings(h, at):
                        kept[k] &= sum(n for _, _, n in found) < coverage * len(items.tokens[item])
                    out.append(kept)
                yield pa.array(np.concatenate(out) if out else np.zeros(0, bool))

        return test

    bound_batches(docs.sparkSession)
    for held in blocks(benchmark, tile, block_chars):
        docs = docs.where(clean(held)(F.col("text")))
    return docs
