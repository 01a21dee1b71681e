"""A training corpus from raw documents: quality, near-duplicates, personal data, mixing, tokens.

Each stage takes the rows that the one before kept and returns rows of the columns of documents, the last one tokens. run() writes
every stage as Parquet in the shared folder and reads it again, so a lost executor costs a stage's tasks and no more.

Cases, for all stages: a null or empty text fails the quality rules, and stays as it is in the others; rows that repeat a doc_id are judged each, but are one
document to near-duplicates; a null doc_id links with nothing; an empty table gives an empty result; all columns of documents are carried, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graftwood.llm import bpe, mixing, neardup, personal, quality
from graftwood.session import materialize, relieve_driver


def counted(docs: DataFrame) -> DataFrame:
    """n_chars, where there is such a column, of the texts as they are now."""
    return docs.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else docs


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go, failing lines of the others too."""
    relieve_driver(spark)
    return counted(quality.clean(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays."""
    return neardup.drop_near_duplicates(docs, size=5, percent=80)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document stays, its personal data replaced by names of kinds."""
    return counted(personal.redact(docs))


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    relieve_driver(spark)
    return mixing.mix_documents(docs)


def byte_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids, round_trip."""
    relieve_driver(spark)
    return bpe.encoded(docs, *bpe.vocabulary())


STAGES = [
    ("quality rules", quality_rules),
    ("near-duplicates", near_duplicates),
    ("personal data", personal_data),
    ("mixing sources", mixing_sources),
    ("byte-level BPE", byte_bpe),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)


#: Similarity of full shingle sets, trees and merges by rank are beyond SQL here.
ORACLE_SQL = None

QUERIES = {"pipeline": run}
SQL: dict[str, str] = {}
