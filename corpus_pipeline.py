"""The corpus pipeline: five stages over documents, each reading what the one before has kept.

Every stage takes (spark, docs, sf_dir); ``run`` writes a stage's result as Parquet in the shared folder and
reads it again for the next.  All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from livecurve.functions.session import reach
from livecurve.llm import decontaminate, language_id, ngram_join, quality_rules, sentence_pieces
from livecurve.llm.common import cut, drop_cut, table


#: Encoded stretches that a worker of the last stage keeps; it shares its executor's memory with what earlier stages left.
REMEMBERED = 80_000


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality policy keeps."""
    reach(spark)
    return quality_rules.apply_policy(docs)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a learned language; profiles are learned from the training folds of what came in."""
    reach(spark)
    return language_id.keep(docs, language_id.profiles(language_id.training_rows(docs)))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by five-word shingle sets of similarity 0.8 or more."""
    reach(spark)
    return ngram_join.keep_one(docs, width=5, percent=80)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no window of a benchmark item."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece counts and digests of every document, and whether it decodes to itself."""
    reach(spark)
    return sentence_pieces.encode_decode(docs, remembered=REMEMBERED)


STAGES = [
    ("quality_rules", quality),
    ("language_id", language),
    ("ngram_jaccard_join", near_duplicates),
    ("benchmark_decontamination", decontamination),
    ("sentence_pieces", pieces),
]

#: Language profiles and pieces have no SQL form; tests compare with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), f"pipeline-{name}")
        if before is not None:
            drop_cut(before)  # no stage reads it any more
        before = docs
    return STAGES[-1][1](spark, docs, sf_dir)
