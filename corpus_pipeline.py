"""A corpus pipeline of five stages; each is written as Parquet and read again as the next one's documents.

Rejected documents go, one document of each group of near copies stays (five-word shingles, Jaccard 0.8, smallest id), personal data is
masked in the texts (n_chars follows), sources are mixed to their targets, and what is left is packed in training sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evograph.llm import best_fit_packing, jaccard_join, pii, quality_rules, source_mix
from evograph.llm.common import new_folder, passing, read_table, written


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 8: the documents that pass all rules.

    Null and blank texts have no words and go; repeated rows are judged each and stay or go together; an empty table gives an empty one; further
    columns pass, whatever their names.
    """
    return quality_rules.kept_documents(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 9: of each component of linked documents the one with the smallest id, null ids last.

    Rows are known by their place in the table, which is read from files, so that repeated ids and repeated rows are documents of their own; of
    equal ids the first row stays. Documents without words (null and blank texts) are linked with nothing and stay. An empty table gives an empty one;
    further columns pass, whatever their names.
    """
    place = F.monotonically_increasing_id()
    found = jaccard_join.classes(docs.select(place.alias("doc_id"), "text"), k=5, percent=80)
    ids = docs.select(place.alias("place"), "doc_id").join(found.select(F.col("doc_id").alias("place"), F.col("component_id").alias("group")), "place")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), F.col("place").alias("row")))
    kept = written(ids.groupBy("group").agg(first.alias("first")).select(F.col("first.row").alias("place")), "pipeline-kept")
    return docs.select(place.alias("place"), F.struct(*docs.columns).alias("row")).join(jaccard_join.checked_broadcast(kept), "place", "left_semi").select("row.*")


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 1: every span found is replaced by its kind.

    Null texts stay null and empty ones empty; repeated rows are masked alike; an empty table gives an empty one; further columns pass, whatever their
    names; n_chars, where there is one, follows the text.
    """
    masked = pii.masked(docs)
    return masked.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else masked


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: every document as often as the mix takes it.

    Null and empty texts cost nothing and stay once; null sources are one source; equal keys are told apart by id, then by the row's place; an
    empty table gives an empty one; further columns pass, whatever their names.
    """
    return source_mix.mixed(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 2: the places of all documents in sequences.

    Null and empty texts have one row without a bin; repeated rows and ids are pieces of their own; equal lengths go by id, then by place; an empty table
    gives an empty one; further columns are left behind.
    """
    return best_fit_packing.packed(docs)


STAGES = [
    ("quality rules", quality),
    ("near duplicates", near_duplicates),
    ("personal data", personal_data),
    ("source mix", mix),
    ("packing", packing),
]

#: The fitted span classifier and the hashed keys of the mix are beyond SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = new_folder(spark, f"pipeline-{name.replace(' ', '-')}")
        with passing(spark):
            stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
