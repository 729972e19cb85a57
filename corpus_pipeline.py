"""The corpus pipeline: quality rules, exact duplicates, near duplicates, personal data, packing.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept;
each result is written as Parquet and read again as the next stage's documents.
All but the last return the columns of documents; columns beside them pass through,
whatever they are called.

Nulls: a null text is empty, so the quality rules reject it; a null source is the
host ''. A null doc_id is never the one that stays of a group; rows that share a
doc_id, or have none, stay or go together as near duplicates. Repeated rows are
exact duplicates: one stays. Ties: of equal texts the longest original, then the
smallest doc_id stays; of near duplicates the smallest doc_id. Very long texts are
worked on whole. An empty table passes through all stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pcgrid.llm import exact_dedup, jaccard, packing, pii, quality
from pcgrid.llm.common import forget, stored, stored_so_far


#: Near duplicates share at least 80 % of their shingles of five words; op4's own contract has four words and 85 %.
NEAR = jaccard.JaccardParams(width=5, percent=80)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules or their host's verdict reject go."""
    return quality.clean_documents(docs)


def exact_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal texts stays."""
    return exact_dedup.without_copies(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each group of linked documents stays; so do documents without words."""
    found = jaccard.jaccard_components(docs, NEAR)
    stay = found.where(F.col("component_id").eqNullSafe(F.col("doc_id"))).select(F.col("doc_id").alias("_stay")).distinct()
    return docs.join(stay, docs["doc_id"].eqNullSafe(stay["_stay"]), "left_semi")


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Chosen spans are replaced by their kind; n_chars follows the text."""
    return pii.redact(docs).withColumn("n_chars", F.char_length("text").cast("long"))


def length_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with n_tokens and their place: bucket_len, batch_id, slot."""
    return packing.pack(packing.token_lengths(docs))


STAGES = [
    ("quality_rules", quality_rules),
    ("exact_duplicates", exact_duplicates),
    ("near_duplicates", near_duplicates),
    ("personal_data", personal_data),
    ("length_packing", length_packing),
]

#: Boosted trees over candidate spans have no SQL form; tests/llm holds run() against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents. What a stage has written on its way goes once its result stands, and each result once the next one does."""
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), stored_so_far()
    for _, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir))
        forget(spark, before)
    return STAGES[-1][1](spark, docs, sf_dir)
