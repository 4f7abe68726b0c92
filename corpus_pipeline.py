"""The corpus pipeline: stages in order, each written as Parquet and read again.

Every stage works on all that its predecessor kept, and all but the last return the columns of documents.
Rows without id pass like others; texts may be null or empty (the language stage rejects those without a
letter, and long texts that are clearly of another language than their label says); an empty table passes through; extra columns stay as they are.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.llm.common import materialise, table
from seriesmend.llm.op02_bpe import round_trip
from seriesmend.llm.op03_language import agreeing, fit
from seriesmend.llm.op04_ngram_join import jaccard_components
from seriesmend.llm.op05_line_dedup import LineIndex
from seriesmend.llm.op06_decontaminate import clean


def _without(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """The rows of docs whose doc_id is not in ids (one column)."""
    ids = ids.toDF("__rejected").distinct()
    return docs.join(ids, docs["doc_id"].eqNullSafe(ids["__rejected"]), "left_anti")


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter, and those whose label the fitted model contradicts on strong evidence. A low
    score, a few words, or a label that was not learned are no ground to drop a document."""
    return agreeing(docs, fit(docs))


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops lines that an earlier document has; texts and their lengths change."""
    kept = LineIndex.build(docs).kept_rows(docs)
    return kept.withColumn("n_chars", F.length("text").cast("long")).select(docs.columns)


def join_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps of each group of similar documents the one of smallest id."""
    groups = jaccard_components(docs)
    return _without(docs, groups.where("component_id != doc_id").select("doc_id"))


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item."""
    return clean(docs, table(spark, sf_dir, "benchmark"))


def encode_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of what is left."""
    from seriesmend import _tokenizer_assets

    return round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", dedup_lines),
    ("ngram_join", join_near_copies),
    ("decontaminate", decontaminate),
    ("byte_bpe", encode_bpe),
]

#: Language identification is a fitted model, which SQL can't express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
