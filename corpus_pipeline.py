"""A training corpus from documents: language, exact and near duplicates, benchmark leaks, tokens.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and read again as the next
stage's docs. All but the last return the columns of docs. Rows with a null doc_id are never dropped as duplicates. A
null text has no letters and goes with the first stage; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treewindow.llm import byte_bpe, exact_dedup, fm_index, language_id, parity_join
from treewindow.llm.common import small_batches, table, unused, written


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can be told stay: those with a letter."""
    small_batches(spark)
    model = language_id.fitted(language_id.training_words(docs), language_id.default_pieces())
    found = unused("lang_pred", docs.columns)
    return same_columns(docs, language_id.identified(docs, model, through=found).filter(F.col(found) != language_id.UNDETERMINED))


def same_columns(docs: DataFrame, rows: DataFrame) -> DataFrame:
    return rows.select(*[F.col(f"`{c}`") for c in docs.columns])


def without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    return same_columns(docs, docs.join(gone.select("doc_id"), "doc_id", "left_anti"))


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents equal up to white space, the one with the smallest doc_id stays."""
    return without(docs, exact_dedup.exact_dedup(docs).filter(~F.col("kept")))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near duplicates, the document with the smallest doc_id stays."""
    return without(docs, parity_join.near_duplicates(docs).filter("component_id <> doc_id"))


def benchmark_free(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a ten-word window of the benchmark stay."""
    found = unused("contaminated", docs.columns)
    return same_columns(docs, fm_index.contamination(docs, table(spark, sf_dir, "benchmark"), through=found).filter(~F.col(found)))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every text as token ids: their number, and digests of the ids and of what they decode to."""
    return byte_bpe.encoded(docs, *byte_bpe.default_vocabulary())


STAGES = [
    ("language", known_language),
    ("exact-copies", exact_copies),
    ("near-copies", near_copies),
    ("benchmark", benchmark_free),
    ("tokens", tokens),
]

#: The language model and the tokenizer have no SQL form; tests/llm hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
