"""Similarity of topics by inverted index: topics meet on their shared terms only."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from evograph.operators.topics import period_of

DIGITS = 6


#: Which pairs of topics: of neighbouring periods, of all periods in order, of the same period, or those of a table t1, t2.
Scope = str | DataFrame


def _sides(weights: DataFrame, scope: str) -> tuple[DataFrame, DataFrame, Column]:
    a = weights.select(F.col("topic_id").alias("t1"), period_of(F.col("topic_id")).alias("p1"), "term", F.col("weight").alias("w1"))
    b = weights.select(F.col("topic_id").alias("t2"), period_of(F.col("topic_id")).alias("p2"), "term", F.col("weight").alias("w2"))
    within = {"all": F.col("p1") < F.col("p2"), "same": (F.col("p1") == F.col("p2")) & (F.col("t1") < F.col("t2"))}
    return a, b, within.get(scope, F.col("p2") - F.col("p1") == 1)


def _met(weights: DataFrame, scope: Scope) -> DataFrame:
    """A row for each pair of topics and term that they share."""
    if isinstance(scope, DataFrame):
        a, b, _ = _sides(weights, "all")
        return scope.select("t1", "t2").join(a, "t1").join(b, ["t2", "term"])
    a, b, within = _sides(weights, scope)
    # The later topic's period is part of the key, so that a frequent term is dealt out by period, too.
    if scope == "all":
        last = b.agg(F.max("p2")).first()[0] or 0
        a = a.where(F.col("p1") < last).withColumn("_k", F.explode(F.sequence(F.col("p1") + 1, F.lit(last))))
    else:
        a = a.withColumn("_k", F.col("p1") + (0 if scope == "same" else 1))
    return a.join(b.withColumn("_k", F.col("p2")), ["term", "_k"]).where(within)


def norms(weights: DataFrame) -> DataFrame:
    return weights.groupBy("topic_id").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("norm"))


def cosine(weights: DataFrame, scope: Scope = "adjacent") -> DataFrame:
    """t1, t2, sim; scope: adjacent periods, all pairs of periods in order, pairs within the same period, or a table of pairs."""
    dot = _met(weights, scope).groupBy("t1", "t2").agg(F.sum(F.col("w1") * F.col("w2")).alias("dot"))
    n = norms(weights)
    out = dot.join(n.select(F.col("topic_id").alias("t1"), F.col("norm").alias("n1")), "t1").join(n.select(F.col("topic_id").alias("t2"), F.col("norm").alias("n2")), "t2")
    return out.select("t1", "t2", F.round(F.col("dot") / (F.col("n1") * F.col("n2")), DIGITS).alias("sim"))


def jaccard(weights: DataFrame, scope: Scope = "adjacent") -> DataFrame:
    """Shared terms over all terms of both."""
    shared = _met(weights, scope).groupBy("t1", "t2").agg(F.count("*").alias("c"))
    n = weights.groupBy("topic_id").agg(F.count("*").alias("n"))
    out = shared.join(n.select(F.col("topic_id").alias("t1"), F.col("n").alias("n1")), "t1").join(n.select(F.col("topic_id").alias("t2"), F.col("n").alias("n2")), "t2")
    return out.select("t1", "t2", F.round(F.col("c") / (F.col("n1") + F.col("n2") - F.col("c")), DIGITS).alias("sim"))


def weighted_jaccard(weights: DataFrame, scope: Scope = "adjacent") -> DataFrame:
    """The sum of the smaller weights over the sum of the larger ones, of weights as shares of their topic."""
    total = weights.groupBy("topic_id").agg(F.sum("weight").alias("_all"))
    share = weights.join(total, "topic_id").select("topic_id", "term", (F.col("weight") / F.col("_all")).alias("weight"))
    least = _met(share, scope).groupBy("t1", "t2").agg(F.sum(F.least("w1", "w2")).alias("s"))
    return least.select("t1", "t2", F.round(F.col("s") / (2 - F.col("s")), DIGITS).alias("sim"))


def bhattacharyya(weights: DataFrame, scope: Scope = "adjacent") -> DataFrame:
    """Sum of the geometric means of the two distributions' shares."""
    share = F.col("weight") / F.sum("weight").over(W.partitionBy("topic_id"))
    dot = _met(weights.withColumn("weight", share), scope).groupBy("t1", "t2").agg(F.sum(F.sqrt(F.col("w1") * F.col("w2"))).alias("s"))
    return dot.select("t1", "t2", F.round("s", DIGITS).alias("sim"))


def cosine_from(weights: DataFrame, least: float, scope: str = "adjacent") -> DataFrame:
    """The cosines of at least `least`, exactly, by prefix filtering.

    Terms of a topic go by rarity. The terms before the point where the rest of the vector has less than `least` of its length are its
    prefix. Two unit vectors whose prefixes share no term have a smaller product: it is at most that of the rests' lengths.
    """
    df = weights.groupBy("term").agg(F.count("*").alias("df"))
    order = W.partitionBy("topic_id").orderBy("df", "term")
    unit = weights.join(norms(weights), "topic_id").join(df, "term").withColumn("u", F.col("weight") / F.col("norm"))
    rest = F.sum(F.col("u") * F.col("u")).over(order.rowsBetween(W.currentRow, W.unboundedFollowing))
    prefix = unit.withColumn("_rest", rest).where(F.sqrt("_rest") >= least - 1e-9).select("topic_id", "term", "weight")
    pairs = _met(prefix, scope).select("t1", "t2").distinct()
    a = weights.select(F.col("topic_id").alias("t1"), "term", F.col("weight").alias("w1"))
    b = weights.select(F.col("topic_id").alias("t2"), "term", F.col("weight").alias("w2"))
    dot = pairs.join(a, "t1").join(b, ["t2", "term"]).groupBy("t1", "t2").agg(F.sum(F.col("w1") * F.col("w2")).alias("dot"))
    n = norms(weights)
    out = dot.join(n.select(F.col("topic_id").alias("t1"), F.col("norm").alias("n1")), "t1").join(n.select(F.col("topic_id").alias("t2"), F.col("norm").alias("n2")), "t2")
    return out.select("t1", "t2", F.round(F.col("dot") / (F.col("n1") * F.col("n2")), DIGITS).alias("sim")).where(F.col("sim") >= least)


#: Topics of a block, about: two blocks' similarities, a square of doubles, are held by a task.
BLOCK = 1024
#: Terms that two blocks are multiplied over at a time.
WIDTH = 2048


def dealt(weights: DataFrame, block: int | None = None) -> tuple[DataFrame, int]:
    """topic_id, period, block, terms, weights: a row for each topic; and the number of blocks that each period's topics are dealt out to."""
    pairs = F.collect_list(F.struct("term", F.col("weight").cast("double").alias("weight")))
    period = period_of(F.col("topic_id"))
    counts = weights.select("topic_id").distinct().groupBy(period.alias("period")).count()
    n = max(1, -(-(counts.agg(F.max("count")).first()[0] or 0) // (block or BLOCK)))
    one = weights.groupBy("topic_id").agg(pairs.alias("_t")).withColumn("_t", F.array_sort("_t"))
    return one.select("topic_id", period.alias("period"), F.pmod(F.xxhash64("topic_id"), F.lit(n)).cast("int").alias("block"), F.col("_t.term").alias("terms"), F.col("_t.weight").alias("weights")), n


def _cells(table: pa.Table) -> tuple[np.ndarray, np.ndarray, tuple[np.ndarray, np.ndarray], np.ndarray]:
    """Of the topics of a block, by id: ids; of each entry the place of its topic, its term (the block's terms, and the number among them) and its weight."""
    ids, lists = table.column("topic_id").to_numpy(), table.column("terms").combine_chunks()
    row = np.argsort(np.argsort(ids)).repeat(np.diff(lists.offsets.to_numpy()))
    coded = lists.flatten().dictionary_encode()
    words = np.asarray(coded.dictionary.to_pylist(), object)
    weight = table.column("weights").combine_chunks().flatten().to_numpy(zero_copy_only=False)
    return np.sort(ids), row, (words, coded.indices.to_numpy()), weight


def block_cosines(left: pa.Table, right: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids of the left and of the right block's topics, ascending, and their cosines: -1 for pairs without a shared term."""
    (ids_a, row_a, (words_a, code_a), w_a), (ids_b, row_b, (words_b, code_b), w_b) = _cells(left), _cells(right)
    with np.errstate(all="ignore"):
        norm_a, norm_b = (np.sqrt(np.bincount(row, w * w, n)) for row, w, n in ((row_a, w_a, len(ids_a)), (row_b, w_b, len(ids_b))))
        odd_a, odd_b = ~np.isfinite(norm_a), ~np.isfinite(norm_b)
        place = {t: i for i, t in enumerate(t for t in words_a if t in set(words_b))}
        col_a, col_b = (np.array([place.get(t, -1) for t in words], np.int64)[code] if len(words) else code for words, code in ((words_a, code_a), (words_b, code_b)))
        dot, met = np.zeros((len(ids_a), len(ids_b))), np.zeros((len(ids_a), len(ids_b)), bool)

        def dense(row, col, w, n, low, high):
            own = (col >= low) & (col < high)
            cell = row[own] * (high - low) + col[own] - low
            there = np.bincount(cell, minlength=n * (high - low)).reshape(n, -1) > 0
            return np.bincount(cell, w[own], n * (high - low)).reshape(n, -1), there

        for low in range(0, len(place), WIDTH):
            high = min(low + WIDTH, len(place))
            (a, in_a), (b, in_b) = dense(row_a, col_a, w_a, len(ids_a), low, high), dense(row_b, col_b, w_b, len(ids_b), low, high)
            met |= in_a.astype(np.float32) @ in_b.T.astype(np.float32) > 0
            # A weight that is no number or not finite counts where both have the term only, not times zero.
            exact_a, exact_b = np.where(odd_a[:, None], 0.0, a), np.where(odd_b[:, None], 0.0, b)
            dot += exact_a @ exact_b.T
            for i in np.flatnonzero(odd_a):
                dot[i] += np.where(in_a[i] & in_b, a[i] * b, 0.0).sum(1)
            for j in np.flatnonzero(odd_b):
                dot[~odd_a, j] += np.where(in_a & in_b[j], a * b[j], 0.0).sum(1)[~odd_a]
        scale = 10**DIGITS
        return ids_a, ids_b, np.where(met, np.floor(dot / (norm_a[:, None] * norm_b) * scale + 0.5) / scale, -1.0)


def meetings(weights: DataFrame, block: int | None = None) -> DataFrame:
    """Blocks of neighbouring periods, each with each: _p, _i, _j (the earlier period, its block, the later one's block), later, and the topics of both.

    A topic moves once for each block of the neighbouring periods, not once for each topic and term that it meets there.
    """
    topics, n = dealt(weights, block)
    each, own = F.explode(F.sequence(F.lit(0), F.lit(n - 1))), ["topic_id", "terms", "weights"]
    a = topics.select(F.col("period").alias("_p"), F.col("block").alias("_i"), each.alias("_j"), F.lit(False).alias("later"), *own)
    b = topics.select((F.col("period") - 1).alias("_p"), each.alias("_i"), F.col("block").alias("_j"), F.lit(True).alias("later"), *own)
    return a.unionByName(b)


def two(table: pa.Table) -> tuple[pa.Table, pa.Table]:
    later = table.column("later")
    return table.filter(pc.invert(later)), table.filter(later)


def cosine_blocks(weights: DataFrame, least: float, block: int | None = None) -> DataFrame:
    """The cosines of neighbouring periods of at least `least` (above 0), block by block as a product of matrices: for topics of which most pairs share terms.

    `cosine` has a row for each shared term of a pair; here only the pairs that are shown become rows. t1, t2, sim.
    """
    if least <= 0:
        raise ValueError("pairs without a shared term are not told from others at a threshold of 0")

    def meet(table: pa.Table) -> pa.Table:
        ids_a, ids_b, sim = block_cosines(*two(table))
        # As in SQL, what is no number is above all thresholds.
        i, j = np.nonzero(~(sim < least))
        return pa.table({"t1": ids_a[i], "t2": ids_b[j], "sim": sim[i, j]})

    return meetings(weights, block).groupBy("_p", "_i", "_j").applyInArrow(meet, "t1 long, t2 long, sim double")


def evolution_graph(sim: DataFrame, max_gap: int = 1) -> DataFrame:
    """Edges between topics at most max_gap periods apart, with any similarity above 0."""
    gap = period_of(F.col("t2")) - period_of(F.col("t1"))
    return sim.where((F.col("sim") > 0) & gap.between(1, max_gap))


def cut(graph: DataFrame, beta: float) -> DataFrame:
    return graph.where(F.col("sim") >= beta)


def degrees(graph: DataFrame, betas: list[float]) -> DataFrame:
    """beta_idx, the largest out-degree and in-degree of the graph cut there."""
    out = None
    per = cut_all(graph, betas)
    for side, name in (("t1", "max_out"), ("t2", "max_in")):
        one = per.groupBy("beta_idx", side).count().groupBy("beta_idx").agg(F.max("count").alias(name))
        out = one if out is None else out.join(one, "beta_idx")
    return out


def cut_all(edges: DataFrame, betas: list[float], by: str = "sim") -> DataFrame:
    """The edges once for each threshold that they reach, with beta_idx: an expansion of rows."""
    reached = F.filter(F.array(*(F.struct(F.lit(i).alias("i"), F.lit(float(b)).alias("b")) for i, b in enumerate(betas))), lambda x: x["b"] <= F.col(by))
    return edges.withColumn("_b", F.explode(reached)).withColumn("beta_idx", F.col("_b.i")).drop("_b")


def grid(low: int, high: int, step: int) -> list[float]:
    """Thresholds in hundredths, ascending; whole numbers keep them exact."""
    return [x / 100 for x in range(low, high + 1, step)]
