"""Secret scan with corpus-wide ownership frequency, in DataFrame functions only.

Three fixed patterns give the base spans.  Wider candidates (long mixed tokens)
become spans only if the corpus says that they belong to somebody: their hash
occurs under few owners and in few repositories.  A value that many repositories
or owners share is a copied example.  The same counts tell, for every base
span, an example from an owner's own credential.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from slicegraph.plans.shared import materialise

# The three patterns of the base scan and the least length of what they must hold.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = "AKIA[A-Z0-9]+"
HEX = "[0-9a-f]{16,}"
ASSIGN_LEAST, ACCESS_LEAST = 12, 18
#: Wider candidates: tokens of 20 or more signs that hold a digit, a capital and a small letter.
WIDE = "[A-Za-z0-9+/_=-]{20,}"
KINDS = ("assign", "access", "hex", "owned")


SPANS = "array<struct<start:int,kind:int,end:int,value:string>>"
MARKS = "array<struct<start:int,kind:int,end:int,value:string,owners:bigint,repos:bigint>>"


def _found(text: Column, pattern: str, kind: int, keep) -> Column:
    """Spans (start, kind, end, value) of the leftmost non-overlapping matches that ``keep`` accepts.

    ``split`` gives the texts between the matches, so a running sum over both gives the places (in code points).
    """
    pairs = F.zip_with(F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda gap, hit: F.struct(F.length(gap).alias("gap"), hit.alias("hit")))
    none = F.array().cast(SPANS)

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["gap"]
        end = start + F.coalesce(F.length(x["hit"]), F.lit(0))
        span = F.struct(start.alias("start"), F.lit(kind).alias("kind"), end.alias("end"), x["hit"].alias("value"))
        spans = F.when(x["hit"].isNotNull() & keep(x["hit"]), F.concat(acc["spans"], F.array(span))).otherwise(acc["spans"])
        return F.struct(end.alias("at"), spans.alias("spans"))

    return F.when(text.rlike(pattern), F.aggregate(pairs, F.struct(F.lit(0).alias("at"), none.alias("spans")), step, lambda acc: acc["spans"])).otherwise(none)


def _secret(span: Column) -> Column:
    """What of a match is the credential: the assigned value, else all of it."""
    return F.when(span["kind"] == 0, F.regexp_extract(span["value"], ASSIGN, 2)).otherwise(span["value"])


def _rendered(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def _marked(docs: DataFrame, max_owners: int, max_repos: int, owner_of: Column | None, carry: list[str]) -> DataFrame:
    """(doc, row, base, marks): ``doc`` holds the carried columns, ``marks`` all spans with their owner counts."""
    text = F.coalesce(F.col("text"), F.lit(""))
    repo = F.coalesce(F.col("source").cast("string"), F.lit(""))
    owner = owner_of if owner_of is not None else F.substring_index(repo, "/", 1)
    base = F.concat(
        _found(text, ASSIGN, 0, lambda v: F.length(F.regexp_extract(v, ASSIGN, 2)) >= ASSIGN_LEAST),
        _found(text, ACCESS, 1, lambda v: F.length(v) >= ACCESS_LEAST),
        _found(text, HEX, 2, lambda v: F.lit(True)),
    )
    wide = _found(text, WIDE, 3, lambda v: v.rlike("[0-9]") & v.rlike("[A-Z]") & v.rlike("[a-z]"))
    found = docs.select(F.struct(*[F.col(f"`{c}`") for c in carry]).alias("doc"), F.monotonically_increasing_id().alias("row"), repo.alias("repo"), owner.alias("owner"), F.sort_array(base).alias("base"), wide.alias("wide"))
    found = materialise(found, "secrets")
    each = found.select("row", "repo", "owner", F.explode(F.concat("base", "wide")).alias("s")).select("row", "repo", "owner", F.sha2(_secret(F.col("s")), 256).alias("hash"), "s")
    # Distinct (hash, owner, repo) first, so that a value copied everywhere shrinks before it is counted.
    held = each.select("hash", "owner", "repo").distinct().groupBy("hash").agg(F.countDistinct("owner").alias("owners"), F.count("*").alias("repos"))
    told = each.join(held, "hash").select("row", F.struct("s.start", "s.kind", "s.end", "s.value", "owners", "repos").alias("mark"))
    marks = told.groupBy("row").agg(F.sort_array(F.collect_list("mark")).alias("marks"))
    some = F.size("base") + F.size("wide") > 0
    # Only rows with candidates are joined; the others have no marks.
    joined = found.where(some).join(marks, "row").select("doc", "row", "base", "marks")
    joined = joined.unionByName(found.where(~some).select("doc", "row", "base", F.array().cast(MARKS).alias("marks")))
    # A wider token that lies in a base span says nothing new.
    inside = lambda m: F.exists("base", lambda b: (b["start"] <= m["start"]) & (b["end"] >= m["end"]))
    return joined.withColumn("marks", F.filter("marks", lambda m: (m["kind"] < 3) | (_few(m, max_owners, max_repos) & ~inside(m))))


def _few(mark: Column, max_owners: int, max_repos: int) -> Column:
    return (mark["owners"] <= max_owners) & (mark["repos"] <= max_repos)


def scan(docs: DataFrame, max_owners: int = 2, owner_of: Column | None = None, max_repos: int = 8) -> DataFrame:
    """Scan ``docs(doc_id, text, source)``; a row per document with its base spans and those that the frequencies add.

    Repository is ``source``; owner is ``owner_of``, by default the source's part before the first slash.  Null text
    is empty, null source counts as the empty one, rows that repeat an id stay apart, an empty table gives no rows.
    ``live`` counts base spans whose value at most ``max_owners`` owners hold in at most ``max_repos`` repositories, ``example`` the others.
    """
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long")
    told = lambda keep: F.size(F.filter("marks", lambda m: (m["kind"] < 3) & keep(m))).cast("long")
    return _marked(docs, max_owners, max_repos, owner_of, ["doc_id"]).select(
        F.col("doc.doc_id").cast("long").alias("doc_id"),
        count(0).alias("n_assign"),
        count(1).alias("n_access"),
        count(2).alias("n_hex"),
        F.sha2(_rendered(F.col("base")), 256).alias("base_sha256"),
        _rendered(F.col("marks")).alias("spans"),
        told(lambda m: _few(m, max_owners, max_repos)).alias("live"),
        told(lambda m: ~_few(m, max_owners, max_repos)).alias("example"),
    )


def redact(docs: DataFrame, max_owners: int = 2, owner_of: Column | None = None, mask: str = "[secret]", max_repos: int = 8) -> DataFrame:
    """``docs`` with every span of :func:`scan` replaced by ``mask``; overlapping spans become one.

    Texts without spans, null texts and all other columns stay as they are.
    """

    def step(acc: Column, m: Column) -> Column:
        before = F.concat(acc["out"], F.substring(F.col("doc.text"), acc["at"] + 1, m["start"] - acc["at"]), F.lit(mask))
        return F.struct(F.greatest(acc["at"], m["end"]).alias("at"), F.when(m["start"] >= acc["at"], before).otherwise(acc["out"]).alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    clean = F.aggregate("marks", start, step, lambda acc: F.concat(acc["out"], F.substring(F.col("doc.text"), acc["at"] + 1, F.length("doc.text"))))
    text = F.when(F.col("doc.text").isNull() | (F.size("marks") == 0), F.col("doc.text")).otherwise(clean)
    return _marked(docs, max_owners, max_repos, owner_of, docs.columns).select(*[(text if c == "text" else F.col(f"doc.`{c}`")).alias(c) for c in docs.columns])
