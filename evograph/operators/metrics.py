"""Measures of pivot graphs. Similarities have six digits, so their sums are taken in millionths: whole numbers, the same in any order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

KEY = ["pivot", "beta_idx"]


def micro(x: Column) -> Column:
    return F.round(x * 1_000_000).cast("long")


def _mean_gap(total: Column, n: Column) -> Column:
    """One less the mean of `n` similarities, to six digits, halves upwards: decided in whole numbers."""
    return F.floor((2 * (1_000_000 * n - total) + n) / (2 * n)) / 1_000_000


def compute(edges: DataFrame, side: str) -> DataFrame:
    """For each pivot and threshold: live, revol, pevol_edge, pevol_topic, pevol_incl, split, conv, n_edges, n_topics.

    Edges are summed by other topic first; the second sum moves one row for each topic of a graph.
    """
    other, hub = ("y", "x") if side == "future" else ("x", "y")
    by_topic = edges.groupBy(*KEY, other).agg(F.count("*").alias("e"), F.sum(micro(F.col("rs"))).alias("rs"), F.max(micro(F.col("ps"))).alias("ps"), F.max("d").alias("d"))
    first = by_topic.groupBy(*KEY).agg(
        F.max("d").alias("live"), F.sum("e").alias("n_edges"), F.count("*").alias("n_topics"), F.sum("rs").alias("rs"), F.sum(F.col("ps") * F.col("e")).alias("pe"), F.sum("ps").alias("pt"))
    second = edges.groupBy(*KEY, hub).agg(F.lit(1).alias("one")).groupBy(*KEY).agg(F.count("*").alias("n_hubs"))
    df = first.join(second, KEY)
    split, conv = ("n_hubs", "n_topics") if side == "future" else ("n_topics", "n_hubs")
    return df.select(*KEY, "live", _mean_gap(F.col("rs"), F.col("n_edges")).alias("revol"), _mean_gap(F.col("pe"), F.col("n_edges")).alias("pevol_edge"),
        _mean_gap(F.col("pt"), F.col("n_topics")).alias("pevol_topic"), _mean_gap(1_000_000 + F.col("pt"), F.col("n_topics") + 1).alias("pevol_incl"),
        F.round(F.col("n_edges") / F.col(split), 6).alias("split"), F.round(F.col("n_edges") / F.col(conv), 6).alias("conv"), "n_edges", "n_topics")


def compute_all(future: DataFrame, past: DataFrame) -> DataFrame:
    """Measures of past and future together; live is the sum of both sides'."""
    both = past.withColumn("o", F.col("x")).unionByName(future.withColumn("o", F.col("y")))
    by = both.groupBy(*KEY).agg(F.count("*").alias("n_edges"), F.sum(micro(F.col("rs"))).alias("rs"), F.sum(micro(F.col("ps"))).alias("ps"),
        F.count_distinct("x").alias("sources"), F.count_distinct("y").alias("targets"), F.count_distinct("o").alias("n_topics"))
    side = lambda df, n: df.groupBy(*KEY).agg(F.max("d").alias(n))
    df = by.join(side(future, "lf"), KEY, "left").join(side(past, "lp"), KEY, "left")
    return df.select(*KEY, (F.coalesce("lf", F.lit(0)) + F.coalesce("lp", F.lit(0))).alias("live"), _mean_gap(F.col("rs"), F.col("n_edges")).alias("revol"),
        _mean_gap(F.col("ps"), F.col("n_edges")).alias("pevol_edge"), F.round(F.col("n_edges") / F.col("sources"), 6).alias("split"),
        F.round(F.col("n_edges") / F.col("targets"), 6).alias("conv"), "n_edges", "n_topics")


def liveliness(future: DataFrame, past: DataFrame) -> DataFrame:
    """live_past, live_future, live_total, and whether a pivot is emerging (no past) or decaying (no future)."""
    side = lambda df, n: df.groupBy(*KEY).agg(F.max("d").alias(n))
    df = side(past, "live_past").join(side(future, "live_future"), KEY, "full_outer").fillna(0, ["live_past", "live_future"])
    return df.select(*KEY, "live_past", "live_future", (F.col("live_past") + F.col("live_future")).alias("live_total"), (F.col("live_past") == 0).alias("emerging"), (F.col("live_future") == 0).alias("decaying"))


def from_levels(levels: DataFrame, betas: list[float]) -> DataFrame:
    """Future measures of all thresholds in one pass over level-encoded edges; betas ascend.

    An edge counts in the bucket of the highest threshold that it reaches; sums from the highest bucket downwards give every
    threshold's. A source or target exists from the highest level of its edges on. The work does not grow with the number of thresholds.
    """
    bucket = F.size(F.filter(F.array(*(F.lit(float(b)) for b in betas)), lambda b: b <= F.col("level"))) - 1
    top = levels.withColumn("b", bucket).where("b >= 0")
    edges = top.groupBy("pivot", "b").agg(F.count("*").alias("n_edges"), F.sum(micro(F.col("rs"))).alias("rs"), F.sum(micro(F.col("ps"))).alias("pe"), F.max("d").alias("live"))
    sources = top.groupBy("pivot", "x").agg(F.max("b").alias("b")).groupBy("pivot", "b").agg(F.count("*").alias("n_sources"))
    targets = top.groupBy("pivot", "y").agg(F.max("b").alias("b"), F.max(micro(F.col("ps"))).alias("ps")).groupBy("pivot", "b").agg(F.count("*").alias("n_topics"), F.sum("ps").alias("pt"))
    every = top.select("pivot").distinct().withColumn("b", F.explode(F.array(*(F.lit(i) for i in range(len(betas))))))
    df = every.join(edges, ["pivot", "b"], "left").join(sources, ["pivot", "b"], "left").join(targets, ["pivot", "b"], "left")
    down = W.partitionBy("pivot").orderBy(F.desc("b")).rowsBetween(W.unboundedPreceding, 0)
    run = {c: F.sum(F.coalesce(c, F.lit(0))).over(down) for c in ("n_edges", "rs", "pe", "n_sources", "n_topics", "pt")} | {"live": F.max("live").over(down)}
    df = df.withColumns(run).where("n_edges > 0").withColumnRenamed("b", "beta_idx")
    return df.select("pivot", "beta_idx", "live", _mean_gap(F.col("rs"), F.col("n_edges")).alias("revol"), _mean_gap(F.col("pe"), F.col("n_edges")).alias("pevol_edge"),
        _mean_gap(F.col("pt"), F.col("n_topics")).alias("pevol_topic"), _mean_gap(1_000_000 + F.col("pt"), F.col("n_topics") + 1).alias("pevol_incl"),
        F.round(F.col("n_edges") / F.col("n_sources"), 6).alias("split"), F.round(F.col("n_edges") / F.col("n_topics"), 6).alias("conv"), "n_edges", "n_topics")


def bounds(k: int, t: int, p: int, b: int) -> dict[str, float]:
    """Estimates of sizes from degree k, topics per period t, periods p, thresholds b; `closure_safe` holds in every case."""
    pairs = p * (p - 1) // 2
    return {"graph": k * t * (p - 1), "closure": b * k * t * pairs, "edges": b * k * k * t * pairs, "closure_safe": b * t * t * pairs}
