"""Quality rules with cross-document line frequency, in DataFrame functions only.

Every document gets its base counts.  Lines are normalised and hashed; a line
that stands in more than ``max_docs`` distinct documents of one host, and in more than ``max_percent`` of them,
is boilerplate there and removed; a document that keeps under ``least_left`` of its word
characters is depleted and rejected.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from slicegraph.plans.shared import materialise

# What separates words and what counts as a symbol.
WHITE, SYMBOLS = " \t\n\x0b\x0c\r", "#*$%&|<>"


def _once(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with ``value`` evaluated once, however often a lambda inside reads it."""
    return F.element_at(F.transform(F.array(value), use), 1)


def words(text: Column) -> Column:
    return F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")


def _covered(grams: Column) -> Column:
    """Words under those three-word windows that occur twice or more."""

    def places(p: Column) -> Column:
        at = lambda j, x: F.coalesce(F.get(p, j)["h"] == x["h"], F.lit(False))
        same = lambda x, j: at(j - 1, x) | at(j + 1, x)
        return F.sort_array(F.transform(F.filter(p, same), lambda x: x["i"]))

    ordered = F.sort_array(F.transform(grams, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    start = F.struct(F.lit(0).alias("end"), F.lit(0).alias("n"))
    step = lambda acc, i: F.struct((i + 3).alias("end"), (acc["n"] + i + 3 - F.greatest(acc["end"], i)).alias("n"))
    return F.aggregate(_once(ordered, places), start, step, lambda acc: acc["n"])


def repeat_words(all_words: Column) -> Column:
    """Words that lie in three-word windows found twice or more in the text."""
    grams = lambda w: F.transform(F.sequence(F.lit(1), F.size(w) - 2), lambda i: F.xxhash64(F.element_at(w, i), F.element_at(w, i + 1), F.element_at(w, i + 2)))
    twice = lambda s: F.exists(F.zip_with(F.slice(s, 1, F.size(s) - 1), F.slice(s, 2, F.size(s) - 1), lambda a, b: a == b), lambda x: x)
    # Sorting plain hashes shows cheaply whether any window repeats; only then the places are worked out.
    count = lambda g: F.when(_once(F.sort_array(g), twice), _covered(g)).otherwise(0)
    return _once(all_words, lambda w: F.when(F.size(w) < 4, 0).otherwise(_once(grams(w), count))).cast("long")


def normalised(line: Column) -> Column:
    """Lower case, no space at the ends; digits stay, as lines that differ in a number are different lines."""
    return F.lower(F.trim(line))


def rules(docs: DataFrame, max_docs: int = 6, max_percent: int = 1, least_left: float = 0.3, least_words: int = 50, most_repeated: int = 50) -> DataFrame:
    """Base counts and verdict for each row of ``docs(doc_id, text, source)``.

    Host is ``source``; null is a host of its own, apart from the empty one.  Documents with equal texts are one document in these counts,
    so copies make no boilerplate of each other.  Null text is empty and fails the base rules; rows that repeat an id stay apart; an empty table gives no rows.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    solid = F.translate(text, WHITE, "")
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.length(F.translate(x, WHITE, "")) > 0)
    first = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row"), F.coalesce(F.concat(F.lit("="), F.col("source").cast("string")), F.lit("")).alias("host"), text.alias("text"))
    counted = first.select(
        "doc_id",
        "row",
        "host",
        F.xxhash64("text").alias("content"),
        _once(words(F.col("text")), lambda w: F.struct(F.size(w).cast("long").alias("n"), repeat_words(w).alias("r"))).alias("w"),
        F.length(solid).cast("long").alias("word_chars"),
        (F.length(solid) - F.length(F.translate(solid, SYMBOLS, ""))).cast("long").alias("n_symbols"),
        _once(lines, lambda x: F.struct((F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("dup"), F.transform(x, lambda y: F.struct(F.xxhash64(normalised(y)).alias("line"), F.length(F.translate(y, WHITE, "")).alias("chars"))).alias("all"))).alias("l"),
    )
    counted = materialise(counted, "quality")
    each = counted.select("row", "host", "content", F.explode("l.all").alias("x")).select("row", "host", "content", "x.line", "x.chars")
    # Distinct (host, line, content) spreads a line that is everywhere before its texts are counted.
    seen = each.select("host", "line", "content").distinct().groupBy("host", "line").agg(F.count("*").alias("n_docs")).where(F.col("n_docs") > max_docs)
    hosts = counted.select("host", "content").distinct().groupBy("host").agg(F.count("*").alias("of"))
    common = seen.join(hosts, "host").where(100 * F.col("n_docs") > max_percent * F.col("of")).select("host", "line")
    lost = each.join(common, ["host", "line"]).groupBy("row").agg(F.sum("chars").alias("lost"), F.count("*").alias("lines_removed"))
    out = counted.drop("content", "host").join(lost, "row", "left")
    n, repeated = F.col("w.n"), F.col("w.r")
    failed = (n < least_words) | (100 * repeated > most_repeated * n)
    left = F.col("word_chars") - F.coalesce(F.col("lost"), F.lit(0))
    return out.select(
        "doc_id",
        n.alias("n_words"),
        "word_chars",
        "n_symbols",
        F.col("l.dup").alias("n_dup_lines"),
        repeated.alias("n_repeat_words"),
        failed.alias("base_failed"),
        (~failed & (left >= least_left * F.col("word_chars"))).alias("kept"),
        F.coalesce(F.col("lines_removed"), F.lit(0)).cast("long").alias("n_lines_removed"),
    )
