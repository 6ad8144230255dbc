"""Tables as documents: the given Parquet tables, and text, CSV and JSON files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The fixture's documents have no date: twenty years that do not go with the source.
FIRST_YEAR, YEARS = 1998, 20


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, text, lang, source, pub_year."""
    year = (F.lit(FIRST_YEAR) + (F.col("doc_id") + F.floor(F.col("doc_id") / YEARS)) % YEARS).cast("int")
    return load(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source", year.alias("pub_year"))


def distinct_documents(docs: DataFrame) -> DataFrame:
    """One document of each text, the one with the smallest id. Only ids and hashes of texts are dealt out to find them."""
    keyed = docs.withColumn("_k", F.sha2("text", 256))
    first = keyed.groupBy("_k").agg(F.min("doc_id").alias("doc_id")).select("doc_id")
    return docs.join(first, "doc_id", "left_semi")


def pages_as_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, text: the html without scripts, styles and tags, white space as single blanks."""
    html = F.regexp_replace("html", r"(?s)<(?:script|style)[^>]*>.*?</(?:script|style)>", " ")
    text = F.regexp_replace(F.regexp_replace(html, r"<[^>]*>", " "), r"[ \t\r\n]+", " ")
    return load(spark, sf_dir, "pages").select("page_id", F.trim(text).alias("text"))


def user_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conv_id, turn, text of what users say."""
    return load(spark, sf_dir, "conversations").where("role = 'user'").select("conv_id", "turn", "text")


def order_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as documents: o_orderkey, quarter (from 1995), nation (of the customer) and a term for each line.

    customer and part are the dimension sides; Spark broadcasts them where their size allows.
    """
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", ((F.year("o_orderdate") - 1995) * 4 + F.quarter("o_orderdate") - 1).alias("quarter"))
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = load(spark, sf_dir, "part").select("p_partkey", F.concat_ws("|", "p_name", "p_brand").alias("term"))
    people = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").alias("nation"))
    joined = orders.join(people, orders["o_custkey"] == people["c_custkey"]).join(lines, orders["o_orderkey"] == lines["l_orderkey"]).join(parts, lines["l_partkey"] == parts["p_partkey"])
    return joined.select(F.col("o_orderkey").alias("doc_id"), F.col("quarter").cast("int").alias("quarter"), "nation", "term")


def files(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """Documents in csv, json or text files, with a stated schema: nothing is inferred."""
    if kind == "text":
        return spark.read.text(path, wholetext=True).select(F.monotonically_increasing_id().alias("doc_id"), F.col("value").alias("text"))
    return spark.read.schema(schema).format(kind).option("header", "true").load(path)
