"""Graphs on the given tables against brute force."""

import random

from slicegraph.operators import graphs


def test_shared_rare_words_by_brute_force(spark, tmp_path):
    # Ids of one source lie in three ranges, so the ring crosses their ends.
    rows = [(1, "red fox  runs", "a"), (2, "red hen", "a"), (70_000, "blue hen sits", "a"), (200_000, "blue red", "a"), (5, "common red fox", "b"), (140_000, None, "b"), (6, "", "b")]
    spark.createDataFrame(rows, "doc_id long, text string, source string").write.parquet(f"file://{tmp_path}/documents.parquet")
    got = sorted(map(tuple, graphs.shared_rare_words(spark, f"file://{tmp_path}", 3).collect()))
    held, want = {}, set()
    for i, text, _ in rows:
        for w in set((text or "").split()):
            held.setdefault(w, set()).add(i)
    for ids in held.values():
        if 2 <= len(ids) <= 3:
            want |= {(a, b) for a in ids for b in ids if a != b}
    for source in "ab":
        ids = sorted(i for i, _, s in rows if s == source)
        want |= {p for a, b in zip(ids, ids[1:]) for p in ((a, b), (b, a))}
    assert got == sorted(want)


def test_triangles_by_colours_move_no_wedge(spark):
    """A hub, a clique, loops and edges given twice or both ways; tasks of one colour, and of many."""
    rng = random.Random(3)
    pairs = [(rng.randrange(60), rng.randrange(60)) for _ in range(500)] + [(7, i) for i in range(60)] + [(a * 10**12, b * 10**12) for a in range(1, 9) for b in range(1, 9)]
    near = {}
    for a, b in pairs:
        if a != b:
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
    want = {a: n for a in near if (n := sum(1 for b in near[a] if b > a for c in near[a] & near[b] if c > b))}
    edges = spark.createDataFrame(pairs, "src long, dst long")
    for most in (1_000_000, 60):
        found = graphs.triangles(edges, most) if most == 60 else graphs.triangles(edges)
        assert {r.a: r.n_triangles for r in found.collect()} == want
        assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
    assert graphs.triangles(edges.where("src < 0")).isEmpty()
