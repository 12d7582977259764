"""Brute force, exact round trips and held-out accuracy."""

import itertools
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from slicegraph.llm import chat, components, decontaminate, html, langid, near, neardup, packing, quality, queries, secrets, substring, tokens, wavelet
from slicegraph.llm import text as tx


@pytest.fixture(scope="module")
def docs(sf):
    return pd.read_parquet(f"{sf}/documents.parquet").set_index("doc_id")


@pytest.fixture(scope="module")
def library():
    t = Tokenizer.from_file(tokens.vocabulary())
    t.encode_special_tokens = True
    return t


@settings(max_examples=150, deadline=None)
@given(st.text(st.sampled_from("ab É½²\n\t  .,'&_1é文\x1c\x85\u3000"), max_size=40))
def test_cached_encoding_is_the_librarys(text):
    t = Tokenizer.from_file(tokens.vocabulary()) if not hasattr(test_cached_encoding_is_the_librarys, "t") else test_cached_encoding_is_the_librarys.t
    test_cached_encoding_is_the_librarys.t = t
    assert np.frombuffer(tokens.CachedEncoder().ids(text), "<u4").tolist() == t.encode(text, add_special_tokens=False).ids


def test_wavelet_file(spark, sf, docs, library):
    got = queries.QUERIES["op3_wavelet_tokens"](spark, sf).toPandas().sort_values("doc_id")
    ids = [library.encode(x, add_special_tokens=False).ids + [2] for x in docs.sort_index().text]
    assert got.ids_crc32.tolist() == [zlib.crc32(np.array(x, "<u4").tobytes()) for x in ids]
    assert got.start.tolist() == [0, *np.cumsum([len(x) for x in ids])[:-1].tolist()]
    flat = np.array(list(itertools.chain(*ids)), np.uint32)
    shard = wavelet.WaveletShard(wavelet.encode(flat, [0], [len(flat)]))
    for i in random.Random(1).sample(range(len(flat)), 40):
        t = int(flat[i])
        assert shard.access(i) == t and shard.rank(t, i) == int((flat[:i] == t).sum())
        assert shard.select(t, shard.rank(t, i)) == i
    rare = int(pd.Series(flat).value_counts().index[-1])
    assert shard.locate(rare) == np.flatnonzero(flat == rare).tolist() and shard.count(50_256) == int((flat == 50_256).sum())


@pytest.mark.parametrize("rule", ["norm", "dot"])
def test_packing_plan_respects_every_capacity(rule):
    rng = random.Random(3)
    counts = Counter(rng.randint(1, 99) for _ in range(3000))
    rows = packing.plan(counts, 100, 5, 9801, rule=rule)
    bins: dict = {}
    for length, a, b, first, offset in rows:
        for k in range(b - a):
            bins.setdefault(first + k, []).append((offset, length))
    assert sum(map(len, bins.values())) == 3000
    for items in bins.values():
        items.sort()
        assert [o for o, _ in items] == [sum(n for _, n in items[:i]) for i in range(len(items))]
    assert all(len(x) <= 5 and sum(n for _, n in x) <= 100 and sum(n * n for _, n in x) <= 9801 for x in bins.values())


def test_packing_query(spark, sf, docs, library):
    got = queries.QUERIES["op7_vector_best_fit"](spark, sf).toPandas().sort_values(["sequence_id", "offset"])
    assert (got.groupby("sequence_id").length.cumsum() - got.length == got.offset).all()
    sums = got.groupby("sequence_id").length.sum()
    assert sums.max() <= 1024 and len(sums) <= 1.02 * -(-got.length.sum() // 1024) + 1
    ids = {i: library.encode(x, add_special_tokens=False).ids + [2] for i, x in docs.text.items()}
    assert all(zlib.crc32(np.array(ids[r.doc_id][r.start : r.start + r.length], "<u4").tobytes()) == r.ids_crc32 for r in got.itertuples())
    assert (got[got.piece > 0].length == 1024).all()


def brute_components(sets, percent):
    parent = {i: i for i in sets}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for a, b in itertools.combinations(sorted(sets), 2):
        common = len(sets[a] & sets[b])
        if common and 100 * common >= percent * len(sets[a] | sets[b]):
            x, y = sorted((find(a), find(b)))
            parent[y] = x
    return {i: find(i) for i in sets}


def test_near_duplicates_against_all_pairs(spark, sf, docs):
    got = queries.QUERIES["op8_minhash_near_dedup"](spark, sf).toPandas().set_index("doc_id")
    sets = {}
    for i, x in docs.text.items():
        w = [re.sub("[A-Z]", lambda m: m[0].lower(), y) for y in re.findall(r"[^\x20\x09-\x0D]+", x)]
        sets[i] = set(zip(w, w[1:], w[2:], strict=False)) if len(w) >= 3 else {tuple(w)} if w else set()
    assert got.component_id.to_dict() == brute_components(sets, 85)
    assert got.n_shingles.to_dict() == {i: len(s) for i, s in sets.items()}


def test_large_near_copy_group(spark):
    """Copies that are linked only through others, in buckets of hundreds."""
    rng = random.Random(5)
    base = [f"w{rng.randint(0, 900)}" for _ in range(150)]
    rows = []
    for i in range(300):
        w = list(base)
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(150)] = f"x{rng.randint(0, 10**6)}"
        rows.append((i, " ".join(w)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    from slicegraph.llm import neardup

    got = {r.doc_id: r.component_id for r in neardup.classes(docs, k=3, percent=85).collect()}
    sets = {i: set(zip(*[t.split()[j:] for j in range(3)], strict=False)) for i, t in rows}
    assert got == brute_components(sets, 85)


def test_components(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(150)] + [(i, i + 1) for i in range(300, 340)]
    got = {r.id: r.component for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    parent = {v: v for e in edges for v in e}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for a, b in edges:
        x, y = sorted((find(a), find(b)))
        parent[y] = x
    assert got == {v: find(v) for v in parent if any(v in e and e[0] != e[1] for e in edges)}


def test_tiling_catches_reordered_passages(spark):
    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon".split()
    swapped = "start here " + " ".join(item[10:]) + " middle words " + " ".join(item[:10]) + " end"
    docs = spark.createDataFrame([(1, swapped), (2, " ".join(item[:6]) + " and nothing more"), (3, "ALPHA, Beta gamma; " + " ".join(item[3:]).upper())], "doc_id long, text string")
    got = {r.doc_id: r for r in decontaminate.leaks(docs, spark.createDataFrame([(9, " ".join(item))], "item_id long, text string")).collect()}
    assert got.keys() == {1, 3} and got[1].n_tiles == 2 and got[1].coverage == 1.0
    many = decontaminate.leaks(docs, spark.createDataFrame([(i, " ".join(item)) for i in range(9)], "item_id long, text string"), block_chars=200)
    assert many.count() == 18


def test_tiling_is_greedy_and_disjoint():
    a, b = np.array([1, 2, 3, 4, 5, 6, 7]), np.array([4, 5, 6, 7, 1, 2, 3, 4, 5])
    seeds = [(i, j) for i in range(6) for j in range(8) if (a[i : i + 2] == b[j : j + 2]).all()]
    assert decontaminate.tiles(a, b, 2, seeds) == [(0, 4, 5), (5, 2, 2)]


def test_repeats_finds_every_shared_passage(spark, sf, docs):
    got = set(queries.QUERIES["op1_paragraph_minhash"](spark, sf).toPandas().doc_id)
    seen, shared = {}, set()
    for i, x in docs.text.items():
        w = x.lower().split()
        for k in range(len(w) - 49):
            first = seen.setdefault(tuple(w[k : k + 50]), i)
            if first != i:
                shared |= {first, i}
    assert shared <= got
    assert substring.tune(80) >= 14


def test_language_accuracy(spark, sf, docs):
    got = queries.QUERIES["op5_viterbi_language"](spark, sf).toPandas().set_index("doc_id")
    held = got[got.held_out]
    assert (held.lang_pred == docs.lang.reindex(held.index)).mean() > 0.97
    assert set(got.held_out[got.held_out].index) == {i for i in docs.index if zlib.crc32(str(i).encode()) % 5 == 0}


def test_viterbi_switches_only_when_it_pays():
    rng = np.random.default_rng(1)
    for _ in range(30):
        s, penalty = rng.normal(size=(7, 3)), 1.5
        best = max(itertools.product(range(3), repeat=7), key=lambda p: sum(s[i, k] for i, k in enumerate(p)) - penalty * sum(a != b for a, b in itertools.pairwise(p)))
        value = lambda p: sum(s[i, k] for i, k in enumerate(p)) - penalty * sum(a != b for a, b in itertools.pairwise(p))
        assert abs(value(langid.viterbi(s, penalty)) - value(best)) < 1e-9


def test_mixed_text_has_spans():
    m = langid.Model.fit([("en", "the house and the river with that which was in the north " * 20), ("de", "der fluss und das haus mit dem der im norden war nicht ich " * 20)])
    lang, score, found = langid.Labeller(m, 3.0).label("the river and the house that was with the north. der fluss und das haus nicht mit dem norden war ich der")
    assert [s["lang"] for s in found] == ["en", "de"] and 0.3 < score < 0.7


def test_html_keeps_the_article():
    page = '<html><head><title>x</title><style>p{}</style></head><body><header>Site</header><nav><ul><li><a href="/">Home</a></ul></nav><div class="cookie-notice">We use cookies, accept them all please, thank you very much indeed</div><article><h1>Head&nbsp;line</h1><p>One &amp; two<br>three <b>four</b></p><div class="ad">Buy this now</div><p>Short.</p></article><aside>More</aside><div id="comments"><p>' + "a reader says this " * 20 + "</p></div><form><p>mail</p></form><footer>&copy;</footer><script>var t='<p>no</p>'</script></body></html>"
    assert html.extract(page) == "Head line\n\nOne & two three four\n\nShort."
    plain = "<div><ul><li>a</li><li>b</li></ul></div><div><p>" + "body text goes on " * 10 + "</p><p>last one</p></div>"
    assert "body text" in html.extract(plain) and html.extract(plain).endswith("last one")


@settings(max_examples=200, deadline=None)
@given(st.text(st.sampled_from("\\<|>/s[]INSTstopend_ \nx"), max_size=30), st.sampled_from(["user", "assistant", "", "<|sep|>", "a\nb"]))
def test_chat_round_trip(text, role):
    formatted, a, b = chat.render(role, text)
    assert chat.parse(formatted) == [(role, text, a, b)]
    assert not chat.CONTROL.search(formatted[a:b])
    assert chat.parse(formatted * 2)[1][:2] == (role, text)


def test_quality_counts(spark, sf, docs):
    got = queries.QUERIES["op4_line_frequency"](spark, sf).toPandas().set_index("doc_id")
    for i, x in docs.text.items():
        w = re.findall(r"[^\x20\x09-\x0D]+", x)
        grams, covered = Counter(zip(w, w[1:], w[2:], strict=False)), set()
        for k in range(len(w) - 2):
            if grams[tuple(w[k : k + 3])] > 1:
                covered |= {k, k + 1, k + 2}
        assert (got.n_words[i], got.n_repeat_words[i]) == (len(w), len(covered))


def test_common_lines_deplete_a_document(spark):
    own = lambda i: " ".join(f"own{i}x{j}" for j in range(60))
    boiler = " ".join(f"menu{j}" for j in range(60))
    rows = [(i, f"{own(i)}\n{boiler}", "h") for i in range(9)] + [(100, f"{boiler}\nshort line", "h"), (101, boiler, "other")]
    got = {r.doc_id: r.kept for r in quality.rules(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert not got[100] and got[101] and all(got[i] for i in range(9))


def test_word_hashes():
    a = pa.array(["Ab  cd\tEF", None, "", "x\ny", "ab cd ef"])
    h, at, *_ = tx.words(a, True)
    assert at.tolist() == [0, 3, 3, 3, 5, 8] and (h[0:3] == h[5:8]).all()


def test_pipeline(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert out.count() > 0 and out.groupBy("sequence_id").sum("length").agg({"sum(length)": "max"}).first()[0] <= 1024


def test_short_edited_units_and_rewrapped_paragraphs_are_repeats(spark):
    w = lambda tag, n: [f"{tag}{j}" for j in range(n)]
    wrap = lambda words, n: "\n".join(" ".join(words[j : j + n]) for j in range(0, len(words), n))
    first, last, added = w("a", 20), w("b", 17), [w(f"c{i}x", 8) for i in range(3)]
    rows = [
        (1, " ".join(first)), (2, " ".join(["other", *first[1:]])),
        (3, " ".join(last)), (4, " ".join([*last[:-1], "other"])),
        (5, "\n".join(" ".join(x) for x in added)), (6, "\n".join(" ".join([*x, "more"]) for x in added)),
        (7, "alone\n\n" + wrap(w("d", 60), 5)), (8, wrap(w("d", 60), 4) + "\n\nby itself"),
        (9, " ".join(w("e", 30))),
    ]
    got = {r.doc_id: (r.first_doc_id, r.removable) for r in substring.repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (1, False), 2: (1, True), 3: (3, False), 4: (3, True), 5: (5, False), 6: (5, True), 7: (7, False), 8: (7, True)}


def test_row_wise_sketches_are_the_single_ones():
    rng = np.random.default_rng(4)
    hasher, sizes = tx.MinHash(14, 3), [1, 7, 300, 5]
    parts = [rng.integers(0, 40, n).astype(np.uint64) for n in sizes]
    held, counts = tx.distinct(np.concatenate(parts), np.cumsum(sizes) - sizes)
    sets = [np.unique(p) for p in parts]
    assert counts.tolist() == [len(x) for x in sets]
    many = hasher.signatures(held, np.cumsum(counts) - counts)
    assert (many == [hasher.signature(x) for x in sets]).all() and (hasher.keys(many) == [hasher.keys(x) for x in many]).all()
    assert (hasher.bits(many).T == [hasher.bits(x) for x in many]).all()
    assert (tx.parities_of(held, counts, 2) == [tx.parities(x) for x in sets]).all()


def test_html_windows_decide_beside_an_article_element():
    body = "".join(f"<p>sentence {i} of the body goes on for a good while here</p>" for i in range(6))
    want = "\n\n".join(f"sentence {i} of the body goes on for a good while here" for i in range(6))
    teaser = "<article><p>Read on</p></article>"
    assert html.extract(f"<body>{teaser}<nav>x</nav><div>{body}</div></body>") == want
    assert html.extract(f"<body><article>{body}</article><nav>x</nav><div>{body}</div></body>") == want + "\n\n" + want
    assert html.extract(f"<body><p>by us</p><article><h1>Head</h1>{body}</article><p>the end</p></body>") == "Head\n\n" + want
    assert html.extract(f"<body><p>a</p><p>b</p><p>c</p><div>{body}</div></body>") == "c\n\n" + want


@pytest.mark.parametrize(("percent", "bands", "per_band"), [(80, 14, 3), (85, 25, 6)])
def test_sketch_limit_counts_distinct_minima(percent, bands, per_band):
    rng, p = np.random.default_rng(8), (1 - percent / 100) / 2
    hasher, bits = tx.MinHash(bands, per_band), min(128, bands * per_band)
    one, other = rng.integers(0, 2**32, (2, 4000, bands * per_band), dtype=np.uint64).astype(np.uint32)
    differ = np.bitwise_count((hasher.bits(one) ^ hasher.bits(other)).view(np.uint64)).sum(axis=0)
    assert abs(differ.var() / (bits / 4) - 1) < 0.15
    limit = near.far_bits(percent, bands * per_band)
    tail = lambda k: sum(math.comb(bits, i) * p**i * (1 - p) ** (bits - i) for i in range(k + 1, bits + 1))
    assert tail(limit) <= 1e-9 < tail(limit - 1)


def test_viterbi_finds_a_path_wholly_of_other_labels():
    assert langid.viterbi(np.array([[0, -3.5, -8], [-8, -3.5, 0]]), 6.0).tolist() == [0, 2]
    rng, penalty = np.random.default_rng(6), 3.0
    value = lambda s, p: sum(s[i, k] for i, k in enumerate(p)) - penalty * sum(a != b for a, b in itertools.pairwise(p))
    for _ in range(60):
        s = rng.normal(size=(5, 3))
        best = max(value(s, p) for p in itertools.product(range(3), repeat=5))
        assert abs(value(s, langid.viterbi(s, penalty)) - best) < 1e-9


def test_a_value_in_many_repositories_of_one_owner_is_an_example(spark):
    wide = "Abcdefghij0123456789KLM"
    rows = [(i, f"token = 'samplesample1234' {wide}", f"one/r{i}") for i in range(9)] + [(9, "token = 'ownownownown1234'", "one/r0")]
    got = {r.doc_id: (r.live, r.example, r.spans.count("owned")) for r in secrets.scan(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert got == {i: (0, 1, 0) for i in range(9)} | {9: (1, 0, 0)}
    few = {r.doc_id: (r.live, r.spans.count("owned")) for r in secrets.scan(spark.createDataFrame(rows[1:], "doc_id long, text string, source string")).collect()}
    assert few[1] == (1, 1)


def test_paragraph_banding_against_all_pairs(spark):
    """Units of 8 to 60 words with a word changed, dropped or added anywhere, ends included."""
    rng, k = random.Random(9), 5
    rows = []
    for n in (8, 9, 13, 17, 20, 30, 47, 60):
        for at in (0, 1, n // 2, n - 1):
            for how in ("change", "drop", "add"):
                w = [f"w{rng.randrange(10**6)}" for _ in range(n)]
                other = [*w[:at], *([] if how == "drop" else ["other"]), *w[at + (how != "add") :]]
                rows += [(len(rows), " ".join(w)), (len(rows) + 1, " ".join(other))]
    grams = lambda t: {tuple(t.split()[j : j + k]) for j in range(len(t.split()) - k + 1)}
    linked = {i for (i, a), (j, b) in zip(rows[::2], rows[1::2], strict=True) for i in (i, j) if 100 * len(grams(a) & grams(b)) >= 80 * len(grams(a) | grams(b))}
    got = {r.doc_id for r in substring.repeats(spark.createDataFrame(rows, "doc_id long, text string"), least_run=6).collect()}
    assert len(linked) > 60 and got == linked


def test_tiles_of_repetitive_texts_are_those_of_all_seeds():
    rng = random.Random(11)
    for _ in range(40):
        a, b = ([rng.randrange(3) for _ in range(n)] for n in (12, 25))
        runs = [(n, i, j) for i in range(12) for j in range(25) for n in range(3, 13) if i + n <= 12 and j + n <= 25 and a[i : i + n] == b[j : j + n]]
        used_a, used_b, want = set(), set(), []
        while runs := [(n, i, j) for n, i, j in runs if not used_a & {*range(i, i + n)} and not used_b & {*range(j, j + n)}]:
            n, i, j = min(runs, key=lambda r: (-r[0], r[1], r[2]))
            want.append((i, j, n))
            used_a |= {*range(i, i + n)}
            used_b |= {*range(j, j + n)}
        seeds = [(i, j) for i in range(10) for j in range(23) if a[i : i + 3] == b[j : j + 3]]
        assert decontaminate.tiles(np.array(a), np.array(b), 3, seeds) == want


def test_short_items_match_nothing(spark):
    docs = spark.createDataFrame([(1, "the river and the house"), (2, "one two three four five six")], "doc_id long, text string")
    items = spark.createDataFrame([(1, "the"), (1, "one two three four five"), (2, None)], "item_id long, text string")
    assert [(r.doc_id, r.item_id) for r in decontaminate.leaks(docs, items).collect()] == [(2, 1)]
    assert [r.doc_id for r in decontaminate.decontaminate(docs, items).collect()] == [1]


def test_lines_that_differ_in_a_number_are_different(spark):
    rows = [(i, " ".join(f"row{i}" for _ in range(3)) + f"\nchapter {i} of the book", None if i % 2 else "") for i in range(30)]
    got = quality.rules(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()
    assert all(r.n_lines_removed == 0 for r in got)
    same = [(i, f"own {i}\nthe common line", None if i < 7 else "") for i in range(10)]
    gone = {r.doc_id: r.n_lines_removed for r in quality.rules(spark.createDataFrame(same, "doc_id long, text string, source string")).collect()}
    assert gone == {i: int(i < 7) for i in range(10)}


def test_long_unlike_sets_of_one_bucket_do_not_reach_the_full_check(spark, monkeypatch):
    """Documents that share 71 % of 396 shingles meet in buckets at a limit of 80 %; their parities tell them apart."""
    base, reached, confirmed = [f"w{i}" for i in range(400)], [], near._confirmed
    rows = [(d, " ".join([*base[: 50 * d], *(f"d{d}x{i}" for i in range(30)), *base[50 * d + 30 :]])) for d in range(1, 7)]
    rows += [(7, rows[0][1] + " end")]
    monkeypatch.setattr(near, "_confirmed", lambda pairs, *more: reached.append(pairs.count()) or confirmed(pairs, *more))
    got = {r.doc_id: r.component_id for r in neardup.classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {d: d for d in range(1, 7)} | {7: 1} and sum(reached) == 1


def test_wide_parities_differ_no_more_than_the_sets():
    rng = np.random.default_rng(5)
    for n in (3, 80, 1500):
        a, b = (np.unique(rng.integers(0, 2 * n, n).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) for _ in range(2))
        for bits in (128, 256, near.PARITY):
            differ = int(np.bitwise_count((tx.parities(a, bits) ^ tx.parities(b, bits)).view(np.uint64)).sum())
            assert differ <= len(np.setxor1d(a, b)) and len(tx.parities(a, bits)) == bits // 64
            assert (tx.parities_of(np.concatenate((a, b)), np.array([len(a), len(b)]), 1, bits) == [tx.parities(a, bits), tx.parities(b, bits)]).all()


def test_components_by_stars_are_those_of_the_driver(spark):
    rng = random.Random(3)
    edges = spark.createDataFrame([(rng.randrange(90), rng.randrange(90)) for _ in range(70)] + [(i, i + 1) for i in range(200, 230)] + [(None, 5), (7, 7)], "u long, v long")
    by_stars, on_driver = ({(r.id, r.component) for r in components.components(edges, few=few).collect()} for few in (0, 1000))
    assert by_stars == on_driver and len(on_driver) > 60


def test_copies_are_banded_once_and_equal_buckets_joined_once(spark, monkeypatch):
    """Two thousand copies of a line have keys once a batch, the keys that it shares with a near copy are one bucket, and that copy is found."""
    w = [f"m{j}" for j in range(60)]
    common, edited = " ".join(w), " ".join([*w[:-1], "other"])
    docs = spark.createDataFrame([(i, f"own{i} text here\n\n{common}") for i in range(2000)] + [(5000, edited)], "doc_id long, text string").coalesce(1)
    cut = substring._cut(docs, 5, 14, 3, 6, substring.least_banded(5, 80))
    assert cut.where(F.size("keys") > 0).count() < 10
    made, kept = [], near.materialise

    def written(df, tag, *by):
        out = kept(df, tag, *by)
        if tag == "slim":
            made.append((out.count(), out.select("bucket").distinct().count()))
        return out

    monkeypatch.setattr(near, "materialise", written)
    got = {r.doc_id: r.first_doc_id for r in substring.repeats(docs).collect()}
    assert got == dict.fromkeys([*range(2000), 5000], 0)
    assert made == [(2, 1)]
