"""Every operator and stage on nulls, empty and long texts, repeated rows, clashing columns and empty tables."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from slicegraph.llm import chat, decontaminate, html, langid, neardup, packing, quality, secrets, substring, wavelet

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row string, id string, component string, base int, doc string"
SENTENCE = "the river of the north and the house that was by the old mill in summer "


@pytest.fixture(scope="module")
def odd(spark):
    long = " ".join(f"word{i % 977}" for i in range(60_000))
    rows = [(1, None, "en", "a", 0), (2, "", None, None, 0), (3, "   \n ", "en", "a", 5), (4, SENTENCE * 8, "en", "a", 1), (4, SENTENCE * 8, "en", "a", 1), (5, SENTENCE * 8, "en", None, 1), (None, "alone here", None, None, None), (6, long, "en", "b", 9), (7, "token = 'abcdefghijklmnop1234' ok", "en", "b", 3), (8, "\x00 \U0001f600 é", "fr", "b", 3)]
    return spark.createDataFrame([(*r, "x", "y", "z", 1, "d") for r in rows], SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def bench(spark):
    return spark.createDataFrame([(1, "wholly other words that nobody wrote down before today"), (2, None), (3, "")], "item_id long, text string")


OPERATORS = {
    "repeats": substring.repeats,
    "secrets": secrets.scan,
    "redact": secrets.redact,
    "tokens": wavelet.token_file,
    "quality": quality.rules,
    "language": lambda d: langid.identify(d, langid.fit(d)),
    "pack": packing.pack,
    "near": neardup.classes,
    "dedup": neardup.deduplicate,
    "leaks": lambda d: decontaminate.leaks(d, bench(d.sparkSession)),
    "clean": lambda d: decontaminate.decontaminate(d, bench(d.sparkSession)),
}
WHOLE = {"secrets", "redact", "tokens", "quality", "language", "near", "clean"}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_rows_and_empty_tables(odd, none, name):
    out = OPERATORS[name](odd)
    assert out.count() == odd.count() if name in WHOLE else out.count() >= 0
    assert OPERATORS[name](none).count() == 0


def test_html_and_chat(spark):
    pages = spark.createDataFrame([(1, "u", None), (1, "u", ""), (2, None, "<p>" + "long text here " * 20 + "<p>&lt;b&gt;"), (None, None, "<" * 50)], "page_id long, url string, html string")
    got = html.main_text(pages).collect()
    assert len(got) == 4 and [r.n_chars > 0 for r in sorted(got, key=lambda r: r.n_chars)] == [False, False, False, True]
    assert html.main_text(pages.limit(0)).count() == 0
    turns = spark.createDataFrame([(1, 0, "user", None), (1, 0, "user", None), (1, None, None, "x"), (None, 1, "assistant", "\\ <|stop|> \\")], "conv_id long, turn long, role string, text string")
    back = {r.conv_id: r for r in chat.read_back(chat.format_turns(turns)).collect()}
    assert back[1].n_turns == 3 and back[None].loss_chars == len("\\ <|stop|> \\")
    assert chat.read_back(chat.format_turns(turns.limit(0))).count() == 0


def test_repeated_rows_and_nulls_have_their_stated_results(odd):
    near = neardup.classes(odd).collect()
    assert {r.component_id for r in near if r.doc_id in (4, 5)} == {4} and sum(r.kept for r in near if r.doc_id in (4, 5)) == 1
    assert all(r.n_shingles == 0 and r.kept for r in near if r.doc_id in (1, 2, 3))
    kept = neardup.deduplicate(odd)
    assert kept.columns == odd.columns and kept.count() == odd.count() - 2
    assert {r.doc_id for r in substring.repeats(odd).collect()} == {4, 5}
    text = {r.doc_id: r.text for r in secrets.redact(odd).collect()}
    assert "abcdefghijklmnop1234" not in text[7] and text[7].endswith("' ok")
    assert text[1] is None and text[6] == {r.doc_id: r.text for r in odd.collect()}[6]
    lang = {r.doc_id: (r.lang_pred, r.score) for r in langid.identify(odd, langid.fit(odd)).collect()}
    assert lang[1] == lang[2] == lang[3] == ("und", 0.0)
    assert {r.doc_id: r.n_tokens for r in wavelet.token_file(odd).collect()}[1] == 1


def test_stages_pass_on_all_columns(spark, sf, odd, none):
    docs = odd.select("doc_id", "text", "lang", "source", "n_chars")
    for start in (docs, docs.limit(0)):
        step = start
        for name, stage in corpus_pipeline.STAGES:
            step = corpus_pipeline.materialise(stage(spark, step, sf), "stage")
            if name != corpus_pipeline.STAGES[-1][0]:
                assert step.columns == docs.columns
        assert (step.count() > 0) == (start is docs)
