"""Token ids in wavelet-matrix files, one per shard.

A shard file holds documents in ascending ``doc_id`` order.  Layout (little
endian): magic ``WVM1``; lengths of header and directory; a zstd-compressed
JSON header (token count, bits, zeros of each plane, document ids and lengths);
a directory of plane blocks (offset, bytes, ones before the block); the
blocks, each 65,536 bits of one plane, zstd-compressed on their own.  ``access``,
``rank``, ``select`` and ``locate`` decompress only the blocks that they touch.
"""

from __future__ import annotations

import json
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from slicegraph.llm.tokens import END_ID, CachedEncoder, crc
from slicegraph.plans.shared import bound_batches, shared_path

MAGIC, BLOCK = b"WVM1", 1 << 16
_ONES = np.array([bin(i).count("1") for i in range(256)], np.int64)


def encode(ids: np.ndarray, doc_ids: list, lengths: list[int]) -> bytes:
    """A shard file of these tokens; ``doc_ids`` may hold null."""
    bits = max(1, int(ids.max()).bit_length()) if len(ids) else 1
    kind = np.uint16 if bits <= 16 else np.uint32
    level, zeros, blocks, directory, at = ids.astype(kind), [], [], [], 0
    squeeze = zstandard.ZstdCompressor(level=1)
    for k in reversed(range(bits)):
        plane = (level & kind(1 << k)).astype(bool)
        zeros.append(int(len(plane) - plane.sum()))
        ones = 0
        for i in range(0, len(plane), BLOCK):
            part = plane[i : i + BLOCK]
            packed = squeeze.compress(np.packbits(part).tobytes())
            directory.append((at, len(packed), ones))
            blocks.append(packed)
            at += len(packed)
            ones += int(part.sum())
        level = np.concatenate((np.compress(~plane, level), np.compress(plane, level)))
    header = squeeze.compress(json.dumps({"n": len(ids), "bits": bits, "zeros": zeros, "docs": doc_ids, "lengths": lengths}).encode())
    table = np.array(directory, np.int64).reshape(-1, 3).tobytes()
    return MAGIC + struct.pack("<QQ", len(header), len(table)) + header + table + b"".join(blocks)


class WaveletShard:
    """Read a shard file held as bytes (or a memory map)."""

    def __init__(self, blob: bytes, kept: int = 256):
        if bytes(blob[:4]) != MAGIC:
            raise ValueError("not a wavelet shard")
        head, table = struct.unpack("<QQ", blob[4:20])
        meta = json.loads(zstandard.ZstdDecompressor().decompress(bytes(blob[20 : 20 + head])))
        self.n, self.bits, self.zeros = meta["n"], meta["bits"], meta["zeros"]
        self.doc_ids, self.lengths = meta["docs"], np.array(meta["lengths"], np.int64)
        self.directory = np.frombuffer(blob[20 + head : 20 + head + table], np.int64).reshape(-1, 3)
        self.blob, self.base = blob, 20 + head + table
        self.per_plane = -(-self.n // BLOCK)
        self.open_blocks: dict[int, np.ndarray] = {}
        self.kept = kept

    def _block(self, level: int, b: int) -> np.ndarray:
        key = level * self.per_plane + b
        if key not in self.open_blocks:
            if len(self.open_blocks) >= self.kept:
                self.open_blocks.pop(next(iter(self.open_blocks)))
            at, size, _ = self.directory[key]
            self.open_blocks[key] = np.frombuffer(zstandard.ZstdDecompressor().decompress(bytes(self.blob[self.base + at : self.base + at + size])), np.uint8)
        return self.open_blocks[key]

    def _ones(self, level: int, i: int) -> int:
        """Set bits of a plane before place ``i``."""
        if i <= 0:
            return 0
        b, r = divmod(i, BLOCK)
        if b == self.per_plane:
            b, r = b - 1, BLOCK
        if not r:
            return int(self.directory[level * self.per_plane + b][2])
        packed = self._block(level, b)
        full, rest = divmod(r, 8)
        ones = int(_ONES[packed[:full]].sum()) + (int(_ONES[packed[full] >> (8 - rest)]) if rest else 0)
        return int(self.directory[level * self.per_plane + b][2]) + ones

    def _bit(self, level: int, i: int) -> int:
        b, r = divmod(i, BLOCK)
        return int(self._block(level, b)[r >> 3] >> (7 - (r & 7))) & 1

    def access(self, i: int) -> int:
        """The id at place ``i``."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        token = 0
        for level in range(self.bits):
            bit, ones = self._bit(level, i), self._ones(level, i)
            i = self.zeros[level] + ones if bit else i - ones
            token = token << 1 | bit
        return token

    def _interval(self, token: int, stop: int) -> tuple[int, int]:
        lo, hi = 0, min(stop, self.n)
        if token >> self.bits:
            return 0, 0
        for level in range(self.bits):
            a, b = self._ones(level, lo), self._ones(level, hi)
            lo, hi = (self.zeros[level] + a, self.zeros[level] + b) if token >> (self.bits - 1 - level) & 1 else (lo - a, hi - b)
        return lo, hi

    def rank(self, token: int, stop: int) -> int:
        """Occurrences of ``token`` before place ``stop``."""
        lo, hi = self._interval(token, stop)
        return hi - lo

    def count(self, token: int) -> int:
        return self.rank(token, self.n)

    def _places(self, level: int, bit: int, ranks: np.ndarray) -> np.ndarray:
        """Places in a plane of its set (or unset) bits with these ascending ranks; a block that holds none is not read."""
        first = np.arange(self.per_plane, dtype=np.int64) * BLOCK
        ones = self.directory[level * self.per_plane : (level + 1) * self.per_plane, 2]
        before = ones if bit else first - ones
        block = np.searchsorted(before, ranks, "right") - 1
        out = np.empty(len(ranks), np.int64)
        for b in np.unique(block):
            own = block == b
            bits = np.unpackbits(self._block(level, int(b)))[: self.n - int(first[b])]
            out[own] = first[b] + np.flatnonzero(bits == bit)[ranks[own] - before[b]]
        return out

    def _climb(self, token: int, places: np.ndarray) -> np.ndarray:
        """From places below the last plane, all of ``token`` and ascending, to places in the text."""
        for level in reversed(range(self.bits)):
            bit = token >> (self.bits - 1 - level) & 1
            places = self._places(level, bit, places - self.zeros[level] if bit else places)
        return places

    def select(self, token: int, k: int) -> int:
        """Place of the ``k``-th occurrence, from 0; -1 if there are fewer.  One select on each plane, last to first."""
        lo, hi = self._interval(token, self.n)
        return int(self._climb(token, np.array([lo + k], np.int64))[0]) if 0 <= k < hi - lo else -1

    def locate(self, token: int) -> list[int]:
        """All places of ``token``: its interval below the last plane, climbed at once."""
        lo, hi = self._interval(token, self.n)
        return self._climb(token, np.arange(lo, hi, dtype=np.int64)).tolist() if hi > lo else []

    def tokens(self) -> np.ndarray:
        """All ids in order: planes undone from the last, each by one sequential pass."""
        kind = np.uint16 if self.bits <= 16 else np.uint32
        values = np.zeros(self.n, kind)
        for level in reversed(range(self.bits)):
            parts = [self._block(level, b) for b in range(self.per_plane)]
            plane = np.unpackbits(np.concatenate(parts))[: self.n].astype(bool) if parts else np.zeros(0, bool)
            out, z = np.empty(self.n, kind), self.zeros[level]
            # Places as numbers: a scatter by them takes a quarter of the time of one by a mask.
            out[np.flatnonzero(~plane)] = values[:z]
            out[np.flatnonzero(plane)] = values[z:] | kind(1 << (self.bits - 1 - level))
            values = out
        return values


def write_shards(docs: DataFrame, path: str, tokenizer: str | None = None, end_id: int = END_ID, shard_tokens: int = 1 << 20, entries: int = 1_000_000) -> None:
    """Write ``docs(doc_id, text)`` as wavelet shards: rows of (part, shard, n_tokens, blob), in ascending ``doc_id`` over parts and shards.

    Null text is empty, null ids come first, rows that repeat an id stay in a run.  A shard closes
    at ``shard_tokens`` ids; a longer document has one of its own.  ``entries`` bounds the piece cache of a worker (about 150 bytes each).
    Spark's file committer makes retries safe.
    """
    encoder, end = CachedEncoder(tokenizer, entries), int(end_id).to_bytes(4, "little")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, shard, ids, held, blocks = TaskContext.get().partitionId(), 0, [], 0, []

        def close() -> pa.RecordBatch:
            tokens = np.frombuffer(b"".join(blocks), "<u4")
            blob = encode(tokens, [i for i, _ in ids], [n for _, n in ids])
            return pa.RecordBatch.from_pydict({"part": [part], "shard": [shard], "n_tokens": [len(tokens)], "blob": [blob]}, schema=pa.schema([("part", pa.int32()), ("shard", pa.int32()), ("n_tokens", pa.int64()), ("blob", pa.binary())]))

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                packed = encoder.ids(text.as_py()) + end
                blocks.append(packed)
                ids.append((doc_id, len(packed) // 4))
                held += len(packed) // 4
                if held >= shard_tokens:
                    yield close()
                    shard, ids, held, blocks = shard + 1, [], 0, []
        if ids:
            yield close()

    spark = docs.sparkSession
    bound_batches(spark)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id")
    ordered.mapInArrow(pack, "part int, shard int, n_tokens long, blob binary").write.option("compression", "none").parquet(path)


def read_documents(spark, path: str) -> DataFrame:
    """Documents of a shard folder: (doc_id, start, n_tokens, ids_crc32), from the files alone."""

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                shard = WaveletShard(blob.as_buffer().to_pybytes(), kept=1 << 30)
                tokens, ends = shard.tokens(), np.cumsum(shard.lengths)
                starts = ends - shard.lengths
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(shard.doc_ids, pa.int64()),
                        pa.array(starts + first, pa.int64()),
                        pa.array(shard.lengths, pa.int64()),
                        pa.array([crc(tokens[a:b].astype("<u4").tobytes()) for a, b in zip(starts, ends, strict=True)], pa.int64()),
                    ],
                    ["doc_id", "start", "n_tokens", "ids_crc32"],
                )

    shards = spark.read.parquet(path)
    parts = shards.groupBy("part").agg(F.sum("n_tokens").alias("part_tokens"))
    before = parts.withColumn("before", F.coalesce(F.sum("part_tokens").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    inside: Column = F.coalesce(F.sum("n_tokens").over(Window.partitionBy("part").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    firsts = shards.select("part", "shard", "n_tokens").withColumn("inside", inside).join(before, "part").select("part", "shard", (F.col("inside") + F.col("before")).alias("first"))
    return shards.select("part", "shard", "blob").join(F.broadcast(firsts) if _small(firsts) else firsts, ["part", "shard"]).select("first", "blob").mapInArrow(unpack, "doc_id long, start long, n_tokens long, ids_crc32 long")


def _small(df: DataFrame, rows: int = 1_000_000) -> bool:
    """Whether a few numbers for each shard may be broadcast: at most ``rows`` of them, counted."""
    return df.limit(rows + 1).count() <= rows


def token_file(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """Write ``docs(doc_id, text)`` to a new shard folder and read it back; nulls, repeats and empty tables as in :func:`write_shards`."""
    path = shared_path(docs.sparkSession, "wavelet")
    write_shards(docs, path, tokenizer)
    return read_documents(docs.sparkSession, path)
