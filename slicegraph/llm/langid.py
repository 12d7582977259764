"""Language identification of mixed text: script ranges, per-word scores, Viterbi with a switching penalty.

Texts are scored a batch at a time on their lower-case UTF-8 bytes: a word's score is the sum of the weights of its
one to three byte runs, ends marked, looked up in a hashed table; nothing is kept per word.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from slicegraph.llm import text as tx
from slicegraph.plans.shared import bound_batches

# First and last lead byte of the UTF-8 forms of each script's range.
SCRIPTS = {"latin": [(0x41, 0x7A), (0xC3, 0xC9)], "greek": [(0xCD, 0xCF)], "cyrillic": [(0xD0, 0xD3)], "armenian": [(0xD4, 0xD5)], "hebrew": [(0xD6, 0xD7)], "arabic": [(0xD8, 0xDB)], "indic": [(0xE0, 0xE0)], "georgian": [(0xE1, 0xE1)], "kana": [(0xE3, 0xE3)], "han": [(0xE4, 0xE9)], "hangul": [(0xEA, 0xED)]}
NAMES = [*SCRIPTS, "other"]
_SCRIPT = np.full(256, len(SCRIPTS), np.int64)
for _k, _ranges in enumerate(SCRIPTS.values()):
    for _a, _b in _ranges:
        _SCRIPT[_a : _b + 1] = _k
_LETTER = np.zeros(256, bool)
_LETTER[[*range(97, 123), *range(128, 256)]] = True
TABLE_BITS, LONGEST = 16, 3
_STEP = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F], np.uint32)


def _words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bytes with everything else than letters blank, where texts begin, words' first and past-the-last bytes)."""
    data, offsets = tx.raw(pc.utf8_lower(texts.fill_null("").cast(pa.large_string())))
    data = data.copy()
    n = len(data)
    # Signs and punctuation outside ASCII: Latin-1 signs, general punctuation to arrows, CJK punctuation, emoji.
    for lead, width in ((0xC2, 2), (0xE2, 3), (0xF0, 4)):
        at = np.flatnonzero(data == lead)
        for k in range(width):
            data[at[at + k < n] + k] = 32
    at = np.flatnonzero(data == 0xE3)
    at = at[(at + 2 < n)]
    at = at[data[at + 1] == 0x80]
    for k in range(3):
        data[at + k] = 32
    letters = _LETTER[data]
    data[~letters] = 32
    begin, end = tx.spans(data, offsets)
    return data, offsets, begin, end


def _features(data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> Iterator[np.ndarray]:
    """For each run length, the hashed table row of the run that ends at each byte of a word or at the blank after it.

    A run may begin on the blank before its word; where one does not fit, the row is the table's last, which is zero.
    """
    padded = np.concatenate(([32], data, [32])).astype(np.uint32)  # place i of data is i + 1
    size = (end - begin + 1).astype(np.int32)  # with the blank after the word
    first = np.concatenate(([0], np.cumsum(size)[:-1])).astype(np.int32)
    in_word = np.arange(int(size.sum()), dtype=np.int32) - np.repeat(first, size)
    last = np.repeat((begin + 1).astype(np.int32), size) + in_word
    h = np.zeros(len(last), np.uint32)
    for k in range(1, LONGEST + 1):
        h = (h ^ padded[last]) * _STEP[k - 1]
        h ^= h >> np.uint32(15)
        rows = (h >> np.uint32(32 - TABLE_BITS)).astype(np.int32)
        rows[in_word < k - 2] = 1 << TABLE_BITS
        yield rows
        last -= 1
        np.maximum(last, 0, out=last)


class Model:
    """Languages, which scripts each is written in, and hashed weights."""

    def __init__(self, languages: list[str], scripts: np.ndarray, table: np.ndarray):
        self.languages, self.scripts, self.table = languages, scripts, table

    @classmethod
    def fit(cls, rows: list[tuple[str, str]]) -> Model:
        """Learn from (language, text) rows."""
        by: dict[str, list[str]] = defaultdict(list)
        for language, text in rows:
            by[language].append(text)
        languages = sorted(by)
        counts, used = np.zeros(((1 << TABLE_BITS) + 1, len(languages))), np.zeros((len(NAMES), len(languages)))
        for k, language in enumerate(languages):
            for start in range(0, len(by[language]), 50):
                data, _, begin, end = _words(pa.array(by[language][start : start + 50], pa.string()))
                if not len(begin):
                    continue
                used[:, k] += np.bincount(_SCRIPT[data[begin]], minlength=len(NAMES))
                for rows_ in _features(data, begin, end):
                    counts[:, k] += np.bincount(rows_, minlength=(1 << TABLE_BITS) + 1)
        rate = np.log((counts + 0.5) / (counts.sum(axis=0) + 1.0)) if languages else counts
        # Only differences between languages matter; a run that none has shown counts 0.
        table = np.clip(rate - rate.mean(axis=1, keepdims=True), -4, 4) if languages else rate
        table[counts.sum(axis=1) < 2] = 0
        table[-1] = 0
        return cls(languages, used > 0.01 * used.sum(axis=0), table.astype(np.float32))

    def scores(self, data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Log-probabilities (words, languages); a language not written in a word's script is ruled out."""
        out = np.zeros((len(begin), len(self.languages)))
        if not len(begin) or not self.languages:
            return out
        sums = np.zeros((int((end - begin + 1).sum()), len(self.languages)), np.float32)
        for rows in _features(data, begin, end):
            sums += self.table[rows]
        first = np.concatenate(([0], np.cumsum(end - begin + 1)[:-1]))
        out = np.add.reduceat(sums, first, axis=0).astype(np.float64)
        allowed = self.scripts[_SCRIPT[data[begin]]]
        allowed = allowed | ~allowed.any(axis=1, keepdims=True)
        out = np.where(allowed, out, -np.inf)
        out -= out.max(axis=1, keepdims=True)
        out -= np.log(np.exp(out).sum(axis=1, keepdims=True))
        return np.maximum(out, -8.0)


def viterbi(scores: np.ndarray, penalty: float) -> np.ndarray:
    """Best labels of a row of per-word scores, each switch costing ``penalty``.

    If no stretch of words gains more than the penalty over the best single label, that label is the whole path: a stretch
    of other labels costs a switch for each of its parts, and one more inside the text.  Only a path wholly of others pays
    one switch less than it has parts, so a beginning and a later end must not gain more than the penalty together either.
    """
    sums = scores.sum(axis=0)
    top = int(sums.argmax())
    lead = np.cumsum(scores - scores[:, top : top + 1], axis=0)
    low = np.minimum.accumulate(np.vstack([np.zeros(scores.shape[1]), lead[:-1]]), axis=0)
    ends = np.maximum.accumulate(lead.max(axis=1)) + (lead[-1] - lead).max(axis=1)
    if (lead - low).max() <= penalty and ends.max() <= penalty:
        return np.full(len(scores), top)
    back, best = [], scores[0].tolist()
    labels = range(len(best))
    for row in scores[1:].tolist():
        lead_at = max(labels, key=best.__getitem__)
        moved = best[lead_at] - penalty
        back.append([k if best[k] >= moved else lead_at for k in labels])
        best = [max(b, moved) + x for b, x in zip(best, row, strict=True)]
    path = [max(labels, key=best.__getitem__)]
    for pointers in reversed(back):
        path.append(pointers[path[-1]])
    return np.array(path[::-1])


class Labeller:
    """Labels texts with a model."""

    def __init__(self, model: Model, penalty: float):
        self.model, self.penalty = model, penalty

    def label(self, text: str | None) -> tuple[str, float, list[dict]]:
        return self.label_all(pa.array([text], pa.string()))[0]

    def label_all(self, texts: pa.Array) -> list[tuple[str, float, list[dict]]]:
        """(language, share of letters so labelled, spans of start, end and language in code points) of each text."""
        names = self.model.languages
        data, offsets, begin, end = _words(texts)
        scores = self.model.scores(data, begin, end)
        points = np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))
        at, sizes, out = np.searchsorted(begin, offsets), points[end] - points[begin], []
        for k in range(len(texts)):
            a, b = at[k], at[k + 1]
            if a == b or not names:
                odd = bool(names) and any(c.isalpha() for c in texts[k].as_py() or "")
                out.append((names[0], 1 / len(names), []) if odd else ("und", 0.0, []))
                continue
            path = viterbi(scores[a:b], self.penalty)
            letters = np.bincount(path, sizes[a:b], len(names))
            top, zero, stop = int(letters.argmax()), points[offsets[k]], int(points[offsets[k + 1]] - points[offsets[k]])
            cuts = [0, *(np.flatnonzero(np.diff(path)) + 1).tolist()]
            starts = [int(points[begin[a + c]] - zero) if c else 0 for c in cuts]
            spans = [{"start": x, "end": y, "lang": names[path[c]]} for x, y, c in zip(starts, [*starts[1:], stop], cuts, strict=True)]
            found = float(letters[top] / max(letters.sum(), 1))
            out.append((names[top], found, spans))
            if not _plain_letter(data, begin[a:b]) and not any(c.isalpha() for c in texts[k].as_py()):
                out[-1] = ("und", 0.0, [])
        return out


def _plain_letter(data: np.ndarray, begin: np.ndarray) -> bool:
    """Whether a word begins with an ASCII letter, which settles that the text has letters."""
    return bool((data[begin] < 128).any())


def fold(doc_id: Column) -> Column:
    """crc32 of the id as text, modulo 5; a null id falls in no fold."""
    return F.crc32(doc_id.cast("long").cast("string").cast("binary")) % 5


def fit(docs: DataFrame, per_language: int = 400) -> Model:
    """A model from about ``per_language`` labelled documents of each language, none of them in fold 0.

    That bound (twice it at most in all) keeps the driver's work the same for any input; the sample is drawn by a hash of the id.
    """
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.coalesce(fold(F.col("doc_id")), F.lit(0)) != 0)).select("doc_id", F.col("lang").cast("string").alias("lang"), "text")
    counts = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return Model.fit([])
    share = F.create_map(*[F.lit(x) for lang, n in counts.items() for x in (lang, int(min(1.0, per_language / n) * 1_000_000) or 1)])
    chosen = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < F.element_at(share, F.col("lang"))).select("lang", "text").limit(2 * per_language * len(counts))
    return Model.fit([(r.lang, r.text) for r in chosen.collect()])


def identify(docs: DataFrame, model: Model, penalty: float = 6.0, keep: float | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """Label ``docs``: doc_id, lang_pred, score, spans and the columns ``carry``; with ``keep``, instead the rows of ``docs`` (all columns)
    whose score is at least that.

    Null texts and texts without a letter are ``und`` with score 0; rows that repeat an id stay; an empty table gives no rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    bound_batches(docs.sparkSession)
    if keep is not None:
        # Only texts go to Python and only scores come back; the rows stay where they are.
        @F.arrow_udf("double")
        def score(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
            labeller = Labeller(shared.value, penalty)
            for texts in batches:
                batch = pa.RecordBatch.from_arrays([texts], ["text"])
                yield pa.array([s for part in tx.pieces(batch, "text") for _, s, _ in labeller.label_all(part.column(0))], pa.float64())

        return docs.where(score(F.col("text")) >= keep)
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labeller = Labeller(shared.value, penalty)
        for batch in batches:
            found = [x for part in tx.pieces(batch, "text") for x in labeller.label_all(part.column(names.index("text")))]
            spans = pa.array([f[2] for f in found], pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("lang", pa.string())])))
            yield pa.RecordBatch.from_arrays([batch.column(names.index("doc_id")).cast(pa.int64()), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64()), spans, *(batch.column(names.index(c)) for c in carry)], ["doc_id", "lang_pred", "score", "spans", *carry])

    carried = "".join(f", `{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return docs.mapInArrow(run, f"doc_id long, lang_pred string, score double, spans array<struct<start:int,end:int,lang:string>>{carried}")
