"""Near duplicates of shingle sets: MinHash bands, signature check, exact check, components.

Items with equal sets are one class.  A band's bucket compares its members with
pivots only: the least member in the first round, sixteen in the second, then many times as many (sixteen, 64 for units) in every
further round, and only across components found so far.  The signature is verified inside that join, by a bit of
each of up to 128 minima, and with it set sizes and parity bits, so the join makes rows of likely pairs alone.  A round's links merge
components, so a big group of copies is over after a few rounds, while in the end each two
members of a bucket have been compared or are known to be connected: no link between
different sets that share a bucket is lost and no bucket is expanded into all its pairs.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from functools import reduce
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DataType, NumericType, StructType

from slicegraph.llm import text as tx
from slicegraph.llm.components import components
from slicegraph.plans.shared import discard, materialise

#: Bytes of rows of numbers that may be broadcast; more are joined by a shuffle.
BROADCAST_BYTES = 32 << 20


def sized(df: DataFrame, most: int = BROADCAST_BYTES) -> DataFrame:
    """``df`` with a broadcast hint if its rows, counted, take at most ``most`` bytes; every column must be of a fixed width."""
    rows = most // (16 + _width(df.schema))
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def _width(kind: DataType) -> int:
    """Bytes of a value, if every value takes as many."""
    if isinstance(kind, StructType):
        return 16 + sum(_width(f.dataType) for f in kind)
    if isinstance(kind, NumericType | BooleanType):
        return 8
    raise TypeError(f"{kind} has no fixed width")


#: Parity bits of a document's set: few enough shingles share one that sets of a thousand, too, are told apart.
PARITY = 1024


def sketch_columns(minima: int, parity: int) -> list[str]:
    """Columns of the sketch: a word for each 64 of up to 128 minhash bits, one for each 64 parity bits."""
    return [f"s{i + 1}" for i in range(-(-min(128, minima) // 64))] + [f"p{i + 1}" for i in range(parity // 64)]


def signatures(rows: DataFrame, column: str, k: int, bands: int, per_band: int, lower: bool, parity: int = PARITY) -> DataFrame:
    """``rows`` without ``column``, with n (distinct shingles), fp1, fp2 (the set's fingerprint), keys and the sketch; a set without shingles has no keys."""
    hasher, told = tx.MinHash(bands, per_band), sketch_columns(bands * per_band, parity)
    words = len(told) - parity // 64
    others = [c for c in rows.columns if c != column]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in tx.pieces(whole, column):
                h, at, *_ = tx.words(batch.column(batch.schema.names.index(column)), lower)
                grams = tx.windows(h, k)
                sets = [tx.shingle_set(h, grams, k, a, b) for a, b in zip(at[:-1], at[1:], strict=True)]
                prints = [tx.fingerprint(s) for s in sets]
                keys, sketch = [np.zeros(0, np.int64)] * len(sets), np.zeros((len(told), len(sets)), np.int64)
                for i, s in enumerate(sets):
                    if len(s):
                        m = hasher.signature(s)
                        keys[i], sketch[:, i] = hasher.keys(m), (*hasher.bits(m)[:words], *tx.parities(s, parity))
                made = [pa.array([len(s) for s in sets], pa.int64()), *(pa.array([p[j] for p in prints], pa.int64()) for j in (0, 1)), pa.array(keys, pa.list_(pa.int64())), *map(pa.array, sketch)]
                yield pa.RecordBatch.from_arrays([batch.column(batch.schema.names.index(c)) for c in others] + made, [*others, "n", "fp1", "fp2", "keys", *told])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema if f.name != column)
    return rows.mapInArrow(run, f"{schema}, n long, fp1 long, fp2 long, keys array<long>, " + ", ".join(f"{c} long" for c in told))


def shingles(rows: DataFrame, column: str, k: int, lower: bool) -> DataFrame:
    """``rows`` without ``column``, with ``fp1``, ``fp2`` and the sorted shingle hashes as ``hashes`` (binary, 8 bytes each)."""
    others = [c for c in rows.columns if c != column]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in tx.pieces(whole, column):
                h, at, *_ = tx.words(batch.column(batch.schema.names.index(column)), lower)
                grams = tx.windows(h, k)
                sets = [tx.shingle_set(h, grams, k, a, b) for a, b in zip(at[:-1], at[1:], strict=True)]
                prints = [tx.fingerprint(s) for s in sets]
                made = [pa.array([p[0] for p in prints], pa.int64()), pa.array([p[1] for p in prints], pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())]
                yield pa.RecordBatch.from_arrays([batch.column(batch.schema.names.index(c)) for c in others] + made, [*others, "fp1", "fp2", "hashes"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema if f.name != column)
    return rows.mapInArrow(run, ", ".join(x for x in (schema, "fp1 long, fp2 long, hashes binary") if x))


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int, salts: int = 16) -> DataFrame:
    """The distinct pairs (u, v) with 100 * common >= percent * united, on the full sets.

    All pairs of one ``v`` are dealt to ``salts`` places, each of which gets that set once, ahead of the sets of its partners: a task
    streams through them and holds one set and one batch, however many partners there are.
    """
    dealt = pairs.select("u", "v", F.pmod(F.xxhash64("u"), F.lit(salts)).cast("int").alias("salt"))
    own = dealt.select("v", "salt").distinct().join(sets.select(F.col("id").alias("v"), "hashes"), "v").select("v", "salt", F.lit(None).cast("long").alias("u"), "hashes")
    others = dealt.join(sets.select(F.col("id").alias("u"), "hashes"), "u").select("v", "salt", "u", "hashes")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = np.zeros(0, np.uint64)
        for batch in batches:
            keep = []
            for u, x in zip(batch.column(2).is_valid().to_pylist(), batch.column(3), strict=True):
                b = np.frombuffer(x.as_buffer(), np.uint64)
                if not u:
                    a = b.copy()
                    keep.append(False)
                    continue
                at = np.searchsorted(a, b)
                common = int((a[np.minimum(at, len(a) - 1)] == b).sum())
                keep.append(100 * common >= percent * (len(a) + len(b) - common))
            keep = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(2).filter(keep), batch.column(0).filter(keep)], ["u", "v"])

    # Nulls sort first, so a place's own set comes before its partners'.
    return own.unionByName(others).repartition("v", "salt").sortWithinPartitions("v", "salt", "u").mapInArrow(run, "u long, v long").distinct()


def far_bits(percent: int, minima: int, miss: float = 1e-9) -> int:
    """Bits in which a pair at the threshold differs at most, but for a chance of ``miss``, if the sketch has a bit of each of ``minima`` minima.

    Equal minima agree, others in half of the cases, so the number is binomial; its tail is summed exactly.
    """
    bits, p = min(128, minima), (1 - percent / 100) / 2
    tail, limit = 0.0, bits
    while limit and (tail := tail + math.comb(bits, limit) * p**limit * (1 - p) ** (bits - limit)) <= miss:
        limit -= 1
    return limit


def _near_enough(percent: int, minima: int, sketch: list[str], other: str) -> Column:
    """Whether a row's size and sketch leave room for a link with the one whose columns begin with ``other``.

    The parity bits of two sets differ in no more places than the sets do, so that test loses nothing.
    """
    differ = {kind: reduce(add, (F.bit_count(F.col(c).bitwiseXOR(F.col(other + c))) for c in sketch if c[0] == kind)) for kind in "sp"}
    n, m = F.col("n"), F.col(f"{other}n")
    return (100 * F.least(n, m) >= percent * F.greatest(n, m)) & (differ["s"] <= far_bits(percent, minima)) & ((100 + percent) * differ["p"] <= (100 - percent) * (n + m))


def link(items: DataFrame, sets_of: Callable[[DataFrame], DataFrame], percent: int, minima: int, parity: int = PARITY) -> DataFrame:
    """Components of ``items(id, n, fp1, fp2, keys)`` with a sketch of ``minima`` minima and ``parity`` bits: (fp1, fp2, n, rep, component), a row per distinct non-empty set.

    ``sets_of(ids)`` gives (id, hashes) for the items of ``ids(id)``; component is the least ``id`` reachable.
    """
    full = items.where("n > 0")
    classes = materialise(full.groupBy("fp1", "fp2", "n").agg(F.min("id").alias("rep")), "classes")
    reps = items.join(classes.select(F.col("rep").alias("id")), "id", "left_semi")
    # Narrow rows first: most buckets have one member and are gone before anything else is attached.
    slim = reps.select("id", F.explode("keys").alias("bucket"))
    shared = slim.groupBy("bucket").agg(F.count("*").alias("m")).where("m > 1").select("bucket")
    slim = materialise(slim.join(shared, "bucket"), "slim")
    members = materialise(slim.join(items.select("id", "n", *sketch_columns(minima, parity)), "id").withColumn("component", F.col("id")), "buckets")
    discard(slim)
    labels = _connected(members, sets_of, percent, minima, parity)
    if labels is None:
        return classes.withColumn("component", F.col("rep"))
    return classes.join(labels.withColumnRenamed("id", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))


def link_classes(items: DataFrame, sets_of: Callable[[DataFrame], DataFrame], percent: int, minima: int, parity: int = PARITY) -> DataFrame | None:
    """Components of ``items(id, n, keys)`` with a sketch, as in :func:`link`, where rows with equal ``id`` are copies of each other: (id, component) of every id with a link.

    None without links.  A key is exchanged once, with its id; buckets of the same members are one bucket.
    """
    held = items.select("id", F.explode("keys").alias("key")).repartition("key").dropDuplicates(["key", "id"])
    of_key = Window.partitionBy("key")
    told = held.select("id", F.count("*").over(of_key).alias("m"), *(F.bit_xor(F.xxhash64("id", F.lit(i))).over(of_key).alias(f"x{i}") for i in (1, 2)))
    slim = materialise(told.where("m > 1").select(F.xxhash64("m", "x1", "x2").alias("bucket"), "id").distinct(), "slim")
    wanted = items.select("id", "n", *sketch_columns(minima, parity)).join(sized(slim.select("id").distinct()), "id", "left_semi").dropDuplicates(["id"])
    members = materialise(slim.join(wanted, "id").withColumn("component", F.col("id")), "buckets")
    discard(slim)
    return _connected(members, sets_of, percent, minima, parity, 64)


def _connected(members: DataFrame, sets_of: Callable[[DataFrame], DataFrame], percent: int, minima: int, parity: int, wider: int = 16) -> DataFrame | None:
    """(id, component) of every id with a link, from the written ``members(bucket, id, component, n)`` with their sketch, which are removed; None without links.

    The second round has sixteen pivots a bucket, every further one ``wider`` times as many.
    """
    sketch = sketch_columns(minima, parity)
    known, labels, width = ["id", "component", "n", *sketch], None, 1
    while True:
        # A bucket whose members are all connected is over; pivots have met all others and leave.
        slot = F.pmod(F.xxhash64("id", F.lit(width)), F.lit(width))
        pivots = members.groupBy("bucket", slot.alias("slot")).agg(F.min(F.struct(*known)).alias("p"))
        other = pivots.select(F.col("bucket").alias("at"), *(F.col(f"p.{c}").alias(f"v{c}") for c in known))
        met = members.join(other, (F.col("bucket") == F.col("at")) & (F.col("component") != F.col("vcomponent")) & _near_enough(percent, minima, sketch, "v"))
        pairs = materialise(met.select(F.greatest("id", "vid").alias("u"), F.least("id", "vid").alias("v")).distinct(), "likely")
        found = False
        if not pairs.isEmpty():
            sets = materialise(sets_of(pairs.select(F.col("u").alias("id")).union(pairs.select(F.col("v").alias("id"))).distinct()), "sets")
            new = materialise(_confirmed(pairs, sets, percent), "confirmed")
            discard(sets)
            found = not new.isEmpty()
            if found:
                # What is connected so far is told by its labels.
                old, labels = labels, materialise(components(new if labels is None else new.union(labels)), "labels")
                discard(old, new)
        discard(pairs)
        left = members.join(pivots.select("bucket", F.col("p.id").alias("id")), ["bucket", "id"], "left_anti")
        if found:
            left = left.drop("component").join(labels, "id", "left").withColumn("component", F.coalesce("component", "id"))
        open_ = left.groupBy("bucket").agg(F.min("component").alias("a"), F.max("component").alias("b")).where("a != b").select("bucket")
        old, members = members, materialise(left.join(open_, "bucket").select("bucket", *known), "buckets")
        discard(old)
        if members.isEmpty():
            break
        width *= 16 if width == 1 else wider
    discard(members)
    return labels
