"""How different the topics of a period are, and the choice of their number."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evograph.operators import align
from evograph.operators.topics import period_of


def pairs(weights: DataFrame) -> DataFrame:
    """period, n_pairs and, by join, the similar pairs: only pairs that share a term have rows; the others differ wholly."""
    n = weights.select("topic_id").distinct().groupBy(period_of(F.col("topic_id")).alias("period")).agg(F.count("*").alias("n"))
    return n.select("period", (F.col("n") * (F.col("n") - 1) / 2).cast("long").alias("n_pairs"))


def score(weights: DataFrame, max_sim: float = 0.1) -> DataFrame:
    """period, n_pairs, n_similar, share (null for a single topic) of pairs with more than max_sim similarity."""
    close = align.cosine(weights, "same").where(F.col("sim") > max_sim).groupBy(period_of(F.col("t1")).alias("period")).agg(F.count("*").alias("n_similar"))
    df = pairs(weights).join(close, "period", "left").fillna(0, ["n_similar"])
    return df.select("period", "n_pairs", "n_similar", F.when(F.col("n_pairs") > 0, F.round(F.col("n_similar") / F.col("n_pairs"), 6)).alias("share"))


def distribution(weights: DataFrame, steps: int = 10) -> DataFrame:
    """period, bucket, n: how many pairs have a dissimilarity in each of `steps` equal bands; the last band holds those without a shared term."""
    band = F.least(F.lit(steps - 1), F.floor((1 - F.col("sim")) * steps)).cast("int")
    seen = align.cosine(weights, "same").select(period_of(F.col("t1")).alias("period"), band.alias("bucket")).groupBy("period", "bucket").agg(F.count("*").alias("n"))
    met = seen.groupBy("period").agg(F.sum("n").alias("met"))
    rest = pairs(weights).join(met, "period", "left").select("period", F.lit(steps - 1).alias("bucket"), (F.col("n_pairs") - F.coalesce("met", F.lit(0))).alias("n"))
    return seen.unionByName(rest).groupBy("period", "bucket").agg(F.sum("n").alias("n")).where("n > 0")


def sweep(model: Callable[[int], DataFrame], numbers: list[int], max_sim: float = 0.1) -> DataFrame:
    """k, share over all periods for each number of topics."""
    out = None
    for k in numbers:
        one = score(model(k), max_sim).agg(F.round(F.try_divide(F.sum("n_similar"), F.sum("n_pairs")), 6).alias("share")).select(F.lit(k).alias("k"), "share")
        out = one if out is None else out.unionByName(one)
    return out


def choose(swept: DataFrame, max_share: float = 0.05) -> DataFrame:
    """The largest number of topics whose share of similar pairs stays below max_share: more topics have more specific terms."""
    return swept.where(F.col("share") < max_share).agg(F.max("k").alias("k"))
