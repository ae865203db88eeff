"""A training-data pipeline over ``documents``: five stages, each by one operator.

Every stage takes (spark, docs, sf_dir), works on all rows its predecessor kept and
returns the columns of documents; the last returns the packing. ``run`` writes each
stage's result to the shared folder and reads it back as the next one's input.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repnn.llm import decontam, langmix, neardup, packing, secrets
from repnn.llm.common import quoted, read_table, store

#: a document is rejected as of no known language if no language has this share of it
LEAST_SHARE = 0.34
#: nor one whose mixture explains its trigrams by this much worse (in log-likelihood) than
#: a background where all are equally likely: it is in none of the learned languages
LEAST_FIT = -10.0


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents without letters, without a leading language, or in none of the
    languages. The model is fitted on the training fold of the stage's own input."""
    model = langmix.fit_language_model(docs)
    if not model.languages:  # nothing to judge by: only texts without a letter go
        return docs.where(F.col("text").rlike(r"\p{L}"))
    carried = [quoted(c) for c in docs.columns if c != "text"]
    tagged = docs.select(F.struct(*carried).alias("__row"), "text", F.col("text").alias("body"))
    found = langmix.identify(tagged, model, keys=("__row", "body"))
    kept = found.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SHARE) & (F.col("fit") >= LEAST_FIT))
    return kept.select(*(F.col("body").alias("text") if c == "text" else F.col("__row")[c].alias(c) for c in docs.columns))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return neardup.deduplicate(docs, words=5, percent=80)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.decontaminate(docs, read_table(spark, sf_dir, "benchmark"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs)


def pack_batches(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("language_mixture", keep_known_languages),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("secret_redaction", redact_secrets),
    ("length_buckets", pack_batches),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = store(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs


#: SQL can't express the first stage (a fitted model); tests/llm checks against brute force.
ORACLE_SQL = None
