"""A corpus pipeline of five stages over ``documents``.

Each stage works on all that its predecessor kept, is written as Parquet and
read again.  All stages but the last return the columns of ``documents``.

Defined cases: null and empty texts have no language and go in the first stage;
rows without a doc_id are deduplicated exactly like others and pass the
near-duplicate stage; repeated rows with one id stay or go together; ties go to
the smaller id; very long texts are worked on whole; further columns, whatever
their names, are carried through; empty input gives empty output with the same
columns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensorgrid.llm import exact_dedup, jaccard_join, language, mixing, packing
from tensorgrid.llm.common import materialise, table

#: Least language score of a document that stays.
LEAST_SCORE = 0.2
#: Targets as multiples of the natural totals: toxic text goes, good text is seen half as often again, no clean text less often.
SHARES = {"good": 1.5, "low": 1.1, "toxic": 0.0}


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is not recognised go."""
    profiles = language.learn(docs.filter(F.col("doc_id").isNotNull() & ~language.held_out("doc_id")))
    return language.keep_languages(docs, profiles, least=LEAST_SCORE)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts that are equal but for white space the longest original stays; a row goes by its id and its text together."""
    gone = materialise(exact_dedup.dedup(docs).filter("not kept").select(F.col("doc_id").alias("gone_id"), F.col("mark").alias("gone_mark")).distinct(), "copies")
    same = F.col("doc_id").eqNullSafe(F.col("gone_id")) & (F.xxhash64(F.coalesce("text", F.lit(""))) == F.col("gone_mark"))
    return docs.join(gone, same, "left_anti").select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: five-word shingles, similarity of 0.8 or more."""
    groups = jaccard_join.similar_groups(docs, width=5, num=80, den=100)
    gone = groups.filter("doc_id <> component_id").select("doc_id").distinct()
    return docs.join(materialise(gone, "near-copies"), "doc_id", "left_anti").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are repeated or dropped by their fitted rates."""
    return mixing.resample(docs, mixing.domain_of(table(spark, sf_dir, "labels")), SHARES)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of at most 2048 tokens and their places in sequences."""
    return packing.pack(docs, capacity=2048)


STAGES = [
    ("language ID", identify_language),
    ("exact dedup", drop_copies),
    ("n-gram Jaccard join", drop_near_copies),
    ("mixing sources to target weights", mix_sources),
    ("best-fit packing", pack_sequences),
]

#: SQL cannot express the trained, hashed and packed stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to ``documents``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
