"""Nulls, empty tables, repeated rows and columns whose names clash with those the operators use inside."""

import pytest

from setscout.llm import embeddings, html_text, neardup, preferences, quality, suffixes, url_rules

CLASH = "doc_id long, text string, lang string, source string, n_chars long, k1 long, k2 long, id long, bucket int, chunk int, shard int, component string, _good int, rows int, set_key string"
TEXTS = ["one two three four five six seven eight nine ten " * 8, None, "", " \t\n", "x" * 3000 + " y", "über straße 中文 word " * 30]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en" if i % 2 else None, None, 0, 1, 2, 3, 4, 5, 6, "c", 7, 8, "s") for i, t in enumerate(TEXTS)]
    rows += [rows[0], rows[0], rows[1], (None, TEXTS[0], "en", None, 0, 1, 2, 3, 4, 5, 6, "c", 7, 8, "s")]
    return spark.createDataFrame(rows, CLASH)


def test_stages_keep_columns_and_judge_rows(spark, docs):
    kept = neardup.keep_one(spark, docs, "")
    assert kept.columns == docs.columns
    ids = sorted(r.doc_id if r.doc_id is not None else -1 for r in kept.collect())
    assert ids == [-1, 0, 1, 2, 3, 4, 5]  # one row an id, and the row without an id
    rules = quality.judge(docs, quality.QualityRules(min_words=3, repeat_percent=100), rest=("k1", "rows"))
    assert rules.count() == docs.count() and {"k1", "rows"} <= set(rules.columns)
    assert quality.keep_good(spark, docs, "").columns == docs.columns
    cut = suffixes.cut_repeats(spark, docs, "")
    assert cut.columns == docs.columns and cut.count() == docs.count()


def test_a_failed_text_goes_though_its_id_has_a_good_one(spark):
    clean = [" ".join(f"{a}{b}" for a in "bcdfghkl" for b in ("a", "e", "i", "o", "u", "an", "en", "in")[k % 4 :]) for k in range(4)]
    rows = [(1, clean[0], "en"), (1, "too short", "en"), (2, clean[1], "en"), (3, clean[2], "en")]
    got = quality.keep_good(spark, spark.createDataFrame(rows, "doc_id long, text string, lang string"), "").collect()
    assert "too short" not in {r.text for r in got}


def test_empty_tables_of_the_other_operators(spark):
    none = lambda schema: spark.createDataFrame([], schema)
    assert embeddings.near_duplicates(none("vec_id long, embedding array<float>, label int")).count() == 0
    assert html_text.extract(none("page_id long, url string, html string")).count() == 0
    assert url_rules.filter_urls(none("page_id long, url string")).count() == 0
    assert preferences.adjacent_pairs(none("conv_id long, turn long, role string, text string")).count() == 0


def test_the_pipeline_takes_an_empty_table(spark, docs):
    import corpus_pipeline

    df = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES[:-1]:
        df = stage(spark, df, "")
        assert df.columns == docs.columns
    assert corpus_pipeline.STAGES[-1][1](spark, df, "").count() == 0
