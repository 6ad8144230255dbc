"""Sinks: the pivot store, views over it, and exports for graph viewers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evograph.functions import text


def save(df: DataFrame, folder: str, name: str, by: str | None = "beta_idx") -> None:
    """A table of the store, partitioned by threshold where it has one and sorted by pivot within files, so that a look-up reads a few pages."""
    key = [c for c in ("pivot", "topic_id", "t1") if c in df.columns][:1]
    out = df.sortWithinPartitions(*key) if key else df
    writer = out.write.mode("overwrite").option("compression", "zstd")
    (writer.partitionBy(by) if by and by in df.columns else writer).parquet(f"{folder}/{name}")


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}")


def bucketed(df: DataFrame, table: str, buckets: int, key: str = "pivot") -> None:
    """A table of the warehouse in buckets of pivots: joins of two such tables move nothing."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def register(**tables: DataFrame) -> None:
    """Tables as views for SQL."""
    for name, df in tables.items():
        df.createOrReplaceTempView(name)


#: The views of an archive, by the name of its table.
VIEWS = {
    "weights": "topic_terms", "labels": "topic_labels", "graph": "evolution_graph", "closed": "reachable", "future": "pivot_future", "past": "pivot_past",
    "classes": "pivot_labels", "future_metrics": "metrics_future", "past_metrics": "metrics_past",
}


def catalog(archive) -> dict[str, str]:
    """All tables of a workflow's archive as views, and the two functions that name a topic's parts; view to its columns."""
    register(**{view: getattr(archive, table) for table, view in VIEWS.items()})
    functions(archive.graph.sparkSession)
    return {view: ", ".join(getattr(archive, table).columns) for table, view in VIEWS.items()}


def functions(spark: SparkSession) -> None:
    """Functions for SQL, in SQL, so that they compile into the plan: topic_period, topic_number, gap; term_list and stems of texts."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION topic_period(topic BIGINT) RETURNS INT RETURN CAST(shiftright(topic, 32) AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION topic_number(topic BIGINT) RETURNS INT RETURN CAST(topic & 4294967295 AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gap(one BIGINT, two BIGINT) RETURNS INT RETURN topic_period(two) - topic_period(one)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION term_list(said STRING) RETURNS ARRAY<STRING> RETURN regexp_extract_all(lower(said), '{text.TOKEN % 3}', 0)")
    rule = lambda endings: f"transform(terms, t -> regexp_replace(t, '^(.{{{text.LEAST_STEM},}}?)(?:{'|'.join(endings)})$', '$1'))"
    cases = " ".join(f"WHEN '{lang}' THEN {rule(endings)}" for lang, endings in text.ENDINGS.items())
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION stems(terms ARRAY<STRING>, lang STRING) RETURNS ARRAY<STRING> RETURN CASE lang {cases} ELSE terms END")


def dot(edges: DataFrame, labels: DataFrame, folder: str) -> None:
    """A graph in the dot language, as text lines in any order within the braces. edges: x, y, rs; labels: topic_id, labels."""
    head = F.lit("digraph evolution {")
    nodes = edges.select(F.explode(F.array("x", "y")).alias("topic_id")).distinct().join(labels, "topic_id", "left")
    caption = F.concat_ws("\\n", F.coalesce("labels", F.array().cast("array<string>")))
    one = nodes.select(F.concat(F.lit('  "'), "topic_id", F.lit('" [label="'), F.replace(caption, F.lit('"'), F.lit("'")), F.lit('"];')).alias("value"), F.lit(1).alias("o"))
    two = edges.select(F.concat(F.lit('  "'), "x", F.lit('" -> "'), "y", F.lit('" [penwidth='), F.round(1 + 4 * F.col("rs"), 2), F.lit("];")).alias("value"), F.lit(2).alias("o"))
    ends = edges.sparkSession.range(1).select(head.alias("value"), F.lit(0).alias("o")).unionByName(edges.sparkSession.range(1).select(F.lit("}").alias("value"), F.lit(3).alias("o")))
    # One pivot's graph is small; one file is what viewers take.
    ends.unionByName(one).unionByName(two).coalesce(1).sortWithinPartitions("o", "value").select("value").write.mode("overwrite").text(folder)


def gexf(edges: DataFrame, labels: DataFrame, folder: str) -> None:
    """A graph as GEXF, with the topics' labels and the similarities as weights."""
    spark = edges.sparkSession
    safe = lambda c: F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit('"'), F.lit("&quot;"))
    nodes = edges.select(F.explode(F.array("x", "y")).alias("topic_id")).distinct().join(labels, "topic_id", "left")
    line = lambda text, o: spark.range(1).select(F.lit(text).alias("value"), F.lit(o).alias("o"))
    one = nodes.select(F.concat(F.lit('<node id="'), "topic_id", F.lit('" label="'), safe(F.concat_ws(" ", F.coalesce("labels", F.array().cast("array<string>")))), F.lit('"/>')).alias("value"), F.lit(1).alias("o"))
    two = edges.select(F.concat(F.lit('<edge source="'), "x", F.lit('" target="'), "y", F.lit('" weight="'), "rs", F.lit('"/>')).alias("value"), F.lit(3).alias("o"))
    out = line('<gexf version="1.3"><graph defaultedgetype="directed"><nodes>', 0).unionByName(one).unionByName(line("</nodes><edges>", 2)).unionByName(two).unionByName(line("</edges></graph></gexf>", 4))
    out.coalesce(1).sortWithinPartitions("o", "value").select("value").write.mode("overwrite").text(folder)
