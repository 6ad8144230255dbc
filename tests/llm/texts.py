"""Documents that every operator has to take: nulls, empties, blanks, long texts, repeated rows and ids."""

from __future__ import annotations

ODD = [
    (None, None, None), (1, None, "a"), (2, "", "a"), (3, " \t\n ", None), (4, "word", "b"), (5, "one two three four five six seven eight nine ten eleven twelve", "b"),
    (5, "one two three four five six seven eight nine ten eleven twelve", "b"), (6, "x" * 50_000, "c"), (7, "long text here " * 4000, "c"), (8, "ünï çödé 😀 text with a@b.co and 1.2.3.4", "c"),
]


def docs(spark, rows=None, extra: str = ""):
    """doc_id, text, source and, with `extra`, a further column of that name."""
    df = spark.createDataFrame(ODD if rows is None else rows, "doc_id long, text string, source string")
    if extra:
        from pyspark.sql import functions as F

        df = df.withColumn(extra, F.lit("mine"))
    return df
