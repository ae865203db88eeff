"""The pipeline's stages against plain versions of their decisions."""

import zlib

import corpus_pipeline
import pytest
from pyspark.sql import functions as F

from repnn.llm.common import read_table
from tests.llm import brute

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """Each stage's input and output, written and read again."""
    docs, out = read_table(spark, SF, "documents"), {}
    for name, stage in corpus_pipeline.STAGES:
        path = str(tmp_path_factory.mktemp("stage") / "out")
        stage(spark, docs, SF).write.parquet(path)
        out[name] = (docs, spark.read.parquet(path))
        docs = out[name][1]
    return out


def rows(df):
    return {r.doc_id: r for r in df.collect()}


def plain_kept(docs):
    """Which of (doc_id, text, lang) rows the language stage keeps, by plain mixtures."""
    tables = brute.language_tables([(lang, text) for i, text, lang in docs if lang is not None and i is not None and zlib.crc32(str(i).encode()) % 3 != 1])
    found = {i: brute.language(text, tables) for i, text, _ in docs}
    return {i for i, (lang, share, fit) in found.items() if lang != "und" and share >= corpus_pipeline.LEAST_SHARE and fit >= corpus_pipeline.LEAST_FIT}


def test_language_stage(stages):
    before, after = map(rows, stages["language_mixture"])
    assert after.keys() == plain_kept([(i, r.text, r.lang) for i, r in before.items()])
    assert len(after) >= 0.98 * len(before) and all(after[i] == before[i] for i in after)


def test_language_stage_rejects_what_is_in_no_learned_language(spark):
    docs = read_table(spark, SF, "documents")
    planted = [(10**6 + i, text, None, "planted", len(text)) for i, text in enumerate(["漢字仮名交文 漢語 " * 20, "zqxj vkqz xjqw wvzx kkqj " * 20, "12 34 ½ !!", "Да и нет это слова " * 15])]
    both = docs.unionByName(spark.createDataFrame(planted, "doc_id bigint, text string, lang string, source string, n_chars bigint"))
    kept = rows(corpus_pipeline.keep_known_languages(spark, both, SF)).keys()
    assert not any(i >= 10**6 for i in kept)
    assert kept == plain_kept([(r.doc_id, r.text, r.lang) for r in both.collect()])


def test_duplicates_stage(stages):
    before, after = stages["near_duplicates"]
    want = brute.components([(r.doc_id, r.text) for r in before.collect()], 5)
    assert rows(after).keys() == {i for i, (_, c) in want.items() if c == i}


def test_decontamination_stage(spark, stages):
    before, after = stages["decontamination"]
    items = [(r.item_id, r.text) for r in read_table(spark, SF, "benchmark").collect()]
    docs = before.collect()
    found = brute.contamination([r.text for r in docs], items)
    assert rows(after).keys() == {r.doc_id for r, (_, hit, _) in zip(docs, found, strict=True) if not hit}


def test_secrets_stage(stages):
    before, after = map(rows, stages["secret_redaction"])
    assert before.keys() == after.keys()
    for i, r in after.items():
        assert not brute.base_spans(r.text)
        assert (r.text == before[i].text) or brute.base_spans(before[i].text)
        assert r.n_chars == len(r.text)


def test_packing_stage(stages):
    before, after = stages["length_buckets"]
    assert after.count() == before.count() == after.select("bucket_id", "batch_id", "slot").distinct().count()


LONG = " ".join(f"word{i % 997} of the text" for i in range(30_000))
TIES = " ".join(f"these words come again {i % 7}" for i in range(30))
ODD = [
    [],
    [(1, None, None, None, None), (None, "", None, None, None), (2, "some words here", "en", None, 15)],
    # very long texts, ties, repeated rows and ids, null ids
    [(1, LONG, "en", "s", len(LONG)), (2, LONG + " end", "en", "s", len(LONG) + 4), (3, TIES, "en", "s", 1), (4, TIES, "en", "s", 1), (4, TIES, "en", "s", 1), (5, "one", "fr", "s", 3), (5, "other words of that id", "fr", "s", 3), (None, TIES, None, None, None), (None, TIES, None, None, None), (6, "x" * 100_000, "en", "s", 100_000)],
]


@pytest.mark.parametrize("table", ODD)
def test_stages_take_odd_tables(spark, table):
    docs = spark.createDataFrame(table, "doc_id bigint, text string, lang string, source string, n_chars bigint").withColumn("__row", F.lit(1)).withColumn("body", F.lit("b"))
    if len(table) > 3:  # of copies the smallest id; null ids and an id's other texts stay
        kept = corpus_pipeline.drop_near_duplicates(spark, docs, SF).collect()
        assert sorted(r.doc_id or 0 for r in kept) == [0, 0, 1, 3, 5, 5, 6]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        before = docs.collect()
        docs = stage(spark, docs, SF)
        after = docs.collect()
        assert len(docs.columns) == 7 and len(after) <= len(before)
        docs = spark.createDataFrame(after, docs.schema)
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert packed.count() == docs.count() == packed.select("bucket_id", "batch_id", "slot").distinct().count()
