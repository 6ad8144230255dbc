"""Periods: overlapping windows over years, quarters or timestamps. An expansion of rows, no join and no shuffle."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def containing(time: Column, start: int, length: int, step: int, count: int) -> Column:
    """The numbers of the windows that hold a whole-numbered time: window i is [start + i step, start + i step + length)."""
    offset = time - F.lit(start)
    low = F.greatest(F.lit(0), F.ceil((offset - length + 1) / F.lit(step)).cast("int"))
    high = F.least(F.lit(count - 1), F.floor(offset / F.lit(step)).cast("int"))
    return F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<int>"))


def assign(df: DataFrame, time: str, start: int, length: int, step: int, count: int) -> DataFrame:
    """The rows once for each period that holds them, with `period`."""
    return df.withColumn("period", F.explode(containing(F.col(time), start, length, step, count)))


def hopping(df: DataFrame, ts: str, length: str, step: str, offset: str) -> DataFrame:
    """The rows once for each window of time, with `window`; works on streams, too."""
    return df.withColumn("window", F.window(ts, length, step, offset))


def stats(df: DataFrame, doc: str = "doc_id") -> DataFrame:
    return df.groupBy("period").agg(F.count("*").alias("n_rows"), F.count_distinct(doc).alias("n_docs"))


#: Periods are chosen by whoever models the archive; more than this many are a mistake.
MOST_PERIODS = 10_000


def as_of(times: DataFrame, bounds: DataFrame) -> DataFrame:
    """The last period that starts at or before each time. times: time; bounds: period, start (at most MOST_PERIODS rows).

    The bounds become an array in the plan: no join, and times are not moved.
    """
    rows = bounds.select("start", "period").limit(MOST_PERIODS + 1).collect()
    if len(rows) > MOST_PERIODS:
        raise ValueError(f"there are more than {MOST_PERIODS} periods")
    spans = F.array(*(F.struct(F.lit(r["start"]).alias("start"), F.lit(r["period"]).alias("period")) for r in sorted(rows)))
    last = F.try_element_at(F.filter(spans, lambda s: s["start"] <= F.col("time")), F.lit(-1)) if rows else None
    return times.select("time", last["period"].alias("period") if rows else F.lit(None).cast(bounds.schema["period"].dataType).alias("period"))
