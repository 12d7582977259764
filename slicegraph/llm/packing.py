"""Best-fit packing by three capacities: tokens, documents and attention cost (sum of squared lengths).

Pieces of the full length fill a sequence each.  Of the rest only the number of
each length reaches the driver (at most ``capacity`` numbers, whatever the
input): the longest are placed first, each into the open sequence that fits under every
capacity and scores best, many equal pieces in one step.  The plan then maps the
r-th piece of a length to its sequence and offset, so the result is that of one
global packer while the pieces stay distributed.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slicegraph.llm.tokens import END_ID, CachedEncoder, crc
from slicegraph.plans.shared import materialise


def plan(counts: dict[int, int], capacity: int, max_docs: int, max_attention: int, rule: str = "norm", weights: tuple[float, float, float] = (1.0, 1.0, 1.0)) -> list[tuple[int, int, int, int, int]]:
    """Rows (length, first rank, past-the-last rank, first sequence, offset).

    Open sequences with equal residuals are one group of sequence ranges.  ``rule`` picks the group:
    "norm" has the least weighted norm of what stays free, "dot" the least weighted dot product of piece and free share.
    """
    if rule not in ("norm", "dot"):
        raise ValueError(rule)
    top = (capacity, max_docs, max_attention)
    groups: dict[tuple[int, int, int], list[tuple[int, int]]] = {}
    by_tokens: dict[int, set] = defaultdict(set)  # tokens left -> residuals
    rows, fresh = [], 0

    def put(key: tuple[int, int, int], lo: int, hi: int) -> None:
        if key not in groups:
            groups[key] = []
            by_tokens[key[0]].add(key)
        groups[key].append((lo, hi))

    def best(piece: tuple[int, int, int]) -> tuple[int, int, int] | None:
        found, score = None, None
        for left in sorted(t for t, keys in by_tokens.items() if t >= piece[0] and keys):
            for key in by_tokens[left]:
                if key[1] < piece[1] or key[2] < piece[2]:
                    continue
                if rule == "norm":
                    s = sum(w * ((k - p) / t) ** 2 for w, k, p, t in zip(weights, key, piece, top, strict=True))
                else:
                    s = sum(w * (k / t) * (p / t) for w, k, p, t in zip(weights, key, piece, top, strict=True))
                if score is None or (s, key) < (score, found):
                    found, score = key, s
        return found

    for length in sorted(counts, reverse=True):
        piece, rank, n = (length, 1, length * length), 0, counts[length]
        if piece[2] > max_attention or length > capacity:
            raise ValueError(f"a piece of {length} tokens fits no sequence")
        while rank < n:
            key = best(piece)
            if key is None:
                # open as many sequences as pieces that share none need
                per = min(capacity // length, max_docs, max_attention // piece[2])
                opened = -(-(n - rank) // per)
                put(top, fresh, fresh + opened)
                fresh += opened
                key = top
            take = n - rank
            ranges = groups[key]
            after = tuple(k - p for k, p in zip(key, piece, strict=True))
            while take and ranges:
                lo, hi = ranges.pop()
                use = min(take, hi - lo)
                rows.append((length, rank, rank + use, lo, capacity - key[0]))
                put(after, lo, lo + use)
                if lo + use < hi:
                    ranges.append((lo + use, hi))
                rank, take = rank + use, take - use
            if not ranges:
                del groups[key]
                by_tokens[key[0]].discard(key)
    return rows


def pack(docs: DataFrame, capacity: int = 1024, max_docs: int | None = None, max_attention: int | None = None, rule: str = "norm", weights: tuple[float, float, float] = (1.0, 0.05, 0.05), tokenizer: str | None = None, end_id: int = END_ID) -> DataFrame:
    """Pack ``docs(doc_id, text)``: a row per piece (doc_id, piece, start, length, ids_crc32, sequence_id, offset).

    Null text is empty (its end id alone), an empty table gives no rows, rows that repeat an id are packed each.
    A document over ``capacity`` ids is cut so that only its first piece may be shorter.  Without limits for
    documents and attention these hold as many as the tokens allow.  Full pieces have negative sequence ids.
    """
    encoder, end = CachedEncoder(tokenizer), int(end_id).to_bytes(4, "little")
    limits = (capacity, max_docs or capacity, max_attention or capacity * capacity)
    if limits[2] < capacity * capacity:
        raise ValueError("a full piece costs capacity * capacity")
    fields = [("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("part", pa.int32()), ("turn", pa.int64())]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, seen = TaskContext.get().partitionId(), defaultdict(int)
        for batch in batches:
            out = [[] for _ in fields]
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = encoder.ids(text.as_py()) + end
                n = len(ids) // 4
                head = n % capacity or capacity
                for k, stop in enumerate(range(head, n + 1, capacity)):
                    start = max(0, stop - capacity) if k else 0
                    length = stop - start
                    for column, x in zip(out, (doc_id, k, start, length, crc(ids[4 * start : 4 * stop]), part, seen[length]), strict=True):
                        column.append(x)
                    seen[length] += 1
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, (_, t) in zip(out, fields, strict=True)], [n for n, _ in fields])

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, part int, turn long"
    cuts = materialise(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(cut, schema), "pieces")
    # `turn` numbers the pieces of a length inside a task; the tasks' counts turn it into a rank over all of them.
    per_part = cuts.groupBy("part", "length").agg(F.count("*").alias("n"))
    ahead = per_part.withColumn("ahead", F.coalesce(F.sum("n").over(Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    counts = {r.length: r.n for r in per_part.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    counts.pop(capacity, None)
    rows = np.array(sorted(plan(counts, *limits, rule=rule, weights=weights)), np.int64).reshape(-1, 5)
    lengths, firsts = rows[:, 0].copy(), rows[:, 1].copy()

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.schema.names
            length, rank, part = (batch.column(names.index(c)).to_numpy() for c in ("length", "rank", "part"))
            sequence = -1 - ((part.astype(np.int64) << 40) + batch.column(names.index("turn")).to_numpy())
            offset = np.zeros(len(length), np.int64)
            for size in np.unique(length):
                if size == capacity:
                    continue
                lo, hi = np.searchsorted(lengths, size), np.searchsorted(lengths, size, "right")
                own = np.flatnonzero(length == size)
                at = lo + np.searchsorted(firsts[lo:hi], rank[own], "right") - 1
                sequence[own], offset[own] = rows[at, 3] + rank[own] - rows[at, 1], rows[at, 4]
            keep = [batch.column(names.index(c)) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.RecordBatch.from_arrays([*keep, pa.array(sequence), pa.array(offset)], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    ranked = cuts.join(ahead.select("part", "length", "ahead"), ["part", "length"]).withColumn("rank", F.col("turn") + F.col("ahead"))
    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
