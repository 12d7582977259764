"""Word hashing on Arrow string buffers: whole batches at a time, no Python string per word.

Words are runs of bytes other than space and 0x09-0x0D.  A word's hash is a
polynomial over its bytes modulo 2**64 (random value per byte, odd base),
taken from one running sum over the batch, then mixed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_rng = np.random.default_rng(20240229)
_BYTE = _rng.integers(0, 2**64, 256, dtype=np.uint64)
_BASE = int(_rng.integers(0, 2**63, dtype=np.uint64)) * 2 + 1
_INVERSE = pow(_BASE, -1, 2**64)
_STEP = _rng.integers(0, 2**64, 16, dtype=np.uint64) | np.uint64(1)
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_powers: dict[int, np.ndarray] = {}


def mix(h: np.ndarray) -> np.ndarray:
    """Finalise 64-bit hashes so that every bit depends on all of them."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = 1 << max(16, int(n - 1).bit_length())
        steps = np.full(size, base, np.uint64)
        steps[0] = 1
        have = _powers[base] = np.cumprod(steps, dtype=np.uint64)
    return have[:n]


def pieces(batch: pa.RecordBatch, column: str, limit: int = 1 << 18) -> Iterator[pa.RecordBatch]:
    """Cut a batch so that the texts of a piece take about ``limit`` bytes (one text at least)."""
    sizes = np.diff(raw(batch.column(batch.schema.names.index(column)))[1]) if batch.num_rows else ()
    start, total = 0, 0
    for i, n in enumerate(sizes):
        if total and total + n > limit:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += n
    if start < batch.num_rows:
        yield batch.slice(start)


def raw(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts in a row and where each begins; null counts as empty."""
    texts = texts.fill_null("").cast(pa.large_string())
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = texts.buffers()[2]
    data = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None and len(texts) else np.zeros(0, np.uint8)
    return data, offsets - offsets[0] if len(texts) else np.zeros(1, np.int64)


def spans(data: np.ndarray, edges: np.ndarray, solid_bytes: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """First and past-the-last byte of each word; ``edges`` are places that no word crosses, ``solid_bytes`` what words hold."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    solid = (~_SPACE if solid_bytes is None else solid_bytes)[data]
    begin = solid.copy()
    begin[1:] &= ~solid[:-1]
    inner = edges[(edges > 0) & (edges < n)]
    begin[inner] = solid[inner]
    end = np.zeros(n + 1, bool)
    end[1:] = solid
    end[1:n] &= ~solid[1:]
    end[inner] |= solid[inner - 1]
    return np.flatnonzero(begin), np.flatnonzero(end)


def hash_spans(data: np.ndarray, begin: np.ndarray, end: np.ndarray, lower: bool) -> np.ndarray:
    """A 64-bit hash of each span."""
    if not len(begin):
        return np.zeros(0, np.uint64)
    shown = _LOWER[data] if lower else data
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE[shown] * _power(_BASE, len(data)), out=total[1:])
    inverse = _power(_INVERSE, len(data))
    return mix((total[end] - total[begin]) * inverse[begin] + (end - begin).astype(np.uint64))


def words(texts: pa.Array, lower: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of all words, where each text's words begin, their byte spans, and where each text's bytes begin."""
    data, offsets = raw(texts)
    begin, end = spans(data, offsets)
    return hash_spans(data, begin, end, lower), np.searchsorted(begin, offsets), begin, end, offsets


def windows(h: np.ndarray, k: int) -> np.ndarray:
    """A hash of every run of ``k`` neighbours in ``h``, over all texts (cut per text by the caller)."""
    if len(h) < k:
        return np.zeros(0, np.uint64)
    total = np.zeros(len(h) - k + 1, np.uint64)
    for j in range(k):
        total += h[j : len(h) - k + 1 + j] * _STEP[j]
    return mix(total)


def shingle_set(h: np.ndarray, windowed: np.ndarray, k: int, start: int, stop: int) -> np.ndarray:
    """Sorted distinct ``k``-word shingles of the words ``start:stop``; fewer words are one shingle, none is empty."""
    if stop <= start:
        return np.zeros(0, np.uint64)
    if stop - start < k:
        with np.errstate(over="ignore"):
            return mix(np.array([(h[start:stop] * _STEP[: stop - start]).sum() + np.uint64(stop - start)], np.uint64))
    return np.unique(windowed[start : stop - k + 1])


class MinHash:
    """``bands * rows`` minima of universal hashes (odd multiplier, added constant, high 32 bits) over a shingle set."""

    def __init__(self, bands: int, rows: int):
        rng = np.random.default_rng(7919)
        self.bands, self.rows = bands, rows
        self.a = rng.integers(0, 2**64, bands * rows, dtype=np.uint64) | np.uint64(1)
        self.b = rng.integers(0, 2**64, bands * rows, dtype=np.uint64)
        self.salt = rng.integers(0, 2**64, bands, dtype=np.uint64)

    def signature(self, shingles: np.ndarray) -> np.ndarray:
        least = None
        for i in range(0, len(shingles), 1024):
            part = ((shingles[i : i + 1024, None] * self.a + self.b) >> np.uint64(32)).min(axis=0)
            least = part if least is None else np.minimum(least, part)
        return least.astype(np.uint32)

    def bits(self, signature: np.ndarray) -> np.ndarray:
        """A 128-bit sketch as two words: one hashed bit of each of the first 128 minima, zeros where there are fewer; of rows of signatures, two rows of words."""
        m = signature[..., :128].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.arange(min(128, signature.shape[-1]), dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03)
        out = np.zeros((*signature.shape[:-1], 128), bool)
        out[..., : m.shape[-1]] = mix(m) >> np.uint64(63)
        return np.moveaxis(np.packbits(out, axis=-1).view(np.int64), -1, 0)

    def signatures(self, shingles: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """A signature per set; the sets lie one behind the other in ``shingles``, none of them empty."""
        out = np.empty((len(starts), len(self.a)), np.uint32)
        for i, (a, b) in enumerate(zip(self.a, self.b, strict=True)):
            out[:, i] = np.minimum.reduceat((shingles * a + b) >> np.uint64(32), starts)
        return out

    def keys(self, signature: np.ndarray) -> np.ndarray:
        """One 64-bit bucket key per band, of one signature or of each row of them."""
        rows = signature.reshape(*signature.shape[:-1], self.bands, self.rows).astype(np.uint64)
        return mix((rows * _STEP[: self.rows]).sum(axis=-1, dtype=np.uint64) ^ self.salt).view(np.int64)


def parities(shingles: np.ndarray, bits: int = 256) -> np.ndarray:
    """``bits`` (a power of two), each whether an odd number of shingles falls to it: two sets' bits differ in at most as many places as the sets do."""
    return np.packbits((np.bincount((shingles & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(bool)).view(np.int64)


def distinct(values: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The values of each stretch without repeats, stretches in their order, and how many each has."""
    which = np.repeat(np.arange(len(starts), dtype=np.uint64), np.diff(np.append(starts, len(values))))
    order = np.argsort(values, kind="stable")
    v, w = values[order], which[order]
    fresh = np.ones(len(values), bool)
    fresh[1:] = (v[1:] != v[:-1]) | (w[1:] != w[:-1])
    kept = np.sort(order[fresh])
    return values[kept], np.bincount(which[kept].astype(np.int64), minlength=len(starts))


def parities_of(shingles: np.ndarray, counts: np.ndarray, step: int = 4096, bits: int = 256) -> np.ndarray:
    """:func:`parities` of sets that lie one behind the other, a row each."""
    ends, out = np.concatenate(([0], np.cumsum(counts))), np.empty((len(counts), bits // 64), np.int64)
    for i in range(0, len(counts), step):
        part = counts[i : i + step]
        at = np.repeat(np.arange(len(part)), part) * bits + (shingles[ends[i] : ends[i + len(part)]] & np.uint64(bits - 1)).astype(np.int64)
        odd = (np.bincount(at, minlength=len(part) * bits) & 1).astype(bool).reshape(-1, bits)
        out[i : i + step] = np.packbits(odd, axis=1).view(np.int64)
    return out


def fingerprint(shingles: np.ndarray) -> tuple[int, int]:
    """128 bits that stand for a shingle set."""
    return int(shingles.sum(dtype=np.uint64).view(np.int64)), int(mix(shingles ^ np.uint64(0x9E3779B97F4A7C15)).sum(dtype=np.uint64).view(np.int64))
