"""Pivot graphs: what is reachable from a topic forwards (future) or backwards (past), with the similarity to the pivot.

`level` encodes a whole family: an edge belongs to the pivot's graph at every threshold up to its level, the weakest link
from the pivot through that edge. Cutting the levels gives the graphs of any list of thresholds.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evograph.operators.align import cut_all
from evograph.operators.topics import period_of
from evograph.sources.shared import forget, kept


def future_levels(closed: DataFrame, graph: DataFrame, sim: DataFrame) -> DataFrame:
    """pivot, x, y, rs, ps, d, level. closed: t1, t2, d, w."""
    own = graph.select(F.col("t1").alias("pivot"), F.col("t1").alias("x"), F.col("t2").alias("y"), F.col("sim").alias("rs"), F.col("sim").alias("level"))
    far = closed.select(F.col("t1").alias("pivot"), F.col("t2").alias("x"), "w").join(graph.select(F.col("t1").alias("x"), F.col("t2").alias("y"), F.col("sim").alias("rs")), "x")
    edges = own.unionByName(far.select("pivot", "x", "y", "rs", F.least("w", "rs").alias("level")))
    return _with_pivot_sim(edges, sim, "pivot", "y", period_of(F.col("y")) - period_of(F.col("pivot")))


def past_levels(closed: DataFrame, graph: DataFrame, sim: DataFrame) -> DataFrame:
    """pivot, x, y, rs, ps, d, level: edges x to y that lead to the pivot; ps and d are those of x."""
    own = graph.select(F.col("t2").alias("pivot"), F.col("t1").alias("x"), F.col("t2").alias("y"), F.col("sim").alias("rs"), F.col("sim").alias("level"))
    far = closed.select(F.col("t2").alias("pivot"), F.col("t1").alias("y"), "w").join(graph.select(F.col("t1").alias("x"), F.col("t2").alias("y"), F.col("sim").alias("rs")), "y")
    edges = own.unionByName(far.select("pivot", "x", "y", "rs", F.least("w", "rs").alias("level")))
    return _with_pivot_sim(edges, sim, "x", "pivot", period_of(F.col("pivot")) - period_of(F.col("x")))


def _with_pivot_sim(edges: DataFrame, sim: DataFrame, a: str, b: str, d) -> DataFrame:
    """A pair that shares no term has no row in sim and the similarity 0; its edges stay."""
    s = sim.select(F.col("t1").alias(a), F.col("t2").alias(b), F.col("sim").alias("_ps"))
    out = edges.join(s, [a, b], "left")
    return out.select("pivot", "x", "y", "rs", F.coalesce("_ps", F.lit(0.0)).alias("ps"), d.cast("int").alias("d"), "level")


def at_betas(levels: DataFrame, betas: list[float]) -> DataFrame:
    """The graphs of a list of thresholds: pivot, x, y, rs, ps, d, beta_idx."""
    return cut_all(levels, betas, "level").drop("level")


def history(future: DataFrame, past: DataFrame) -> DataFrame:
    """Past and future together; in a graph without cycles they share no edge."""
    return past.unionByName(future)


def on_demand(graph: DataFrame, topic: int, beta: float, delta: str = "future") -> DataFrame:
    """One pivot's edges x, y, rs, d at query time, by levels outwards. The frontier is part of one period's topics."""
    a, b, sign = ("t1", "t2", 1) if delta == "future" else ("t2", "t1", -1)
    edges = graph.where(F.col("sim") >= beta)
    frontier, parts, d = edges.sparkSession.createDataFrame([(topic,)], "node long"), [], 0
    while True:
        d += 1
        found = kept(edges.join(frontier, edges[a] == frontier["node"]).select("t1", "t2", "sim"), "pivot-hop")
        if found.isEmpty():
            break
        parts.append(found.select(F.col("t1").alias("x"), F.col("t2").alias("y"), F.col("sim").alias("rs"), F.lit(d).alias("d")))
        frontier = found.select(F.col(b).alias("node")).distinct()
    out = parts[0] if parts else graph.where("false").select(F.col("t1").alias("x"), F.col("t2").alias("y"), F.col("sim").alias("rs"), F.lit(0).alias("d"))
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def isolated(topics: DataFrame, graph: DataFrame, betas: list[float]) -> DataFrame:
    """beta_idx, topic_id of the topics without any edge at a threshold."""
    touched = cut_all(graph, betas).select("beta_idx", F.explode(F.array("t1", "t2")).alias("topic_id")).distinct()
    every = topics.select("topic_id").withColumn("beta_idx", F.explode(F.array(*(F.lit(i) for i in range(len(betas))))))
    return every.join(touched, ["beta_idx", "topic_id"], "left_anti").select("beta_idx", "topic_id")


def components(graph: DataFrame, beta: float) -> DataFrame:
    """topic_id, component: the weakly connected components, named by their smallest topic."""
    edges = graph.where(F.col("sim") >= beta)
    both = kept(edges.select(F.col("t1").alias("a"), F.col("t2").alias("b")).unionByName(edges.select(F.col("t2").alias("a"), F.col("t1").alias("b"))), "component-edges")
    labels = kept(both.groupBy(F.col("a").alias("topic_id")).agg(F.least(F.col("topic_id"), F.min("b")).alias("component")), "component-labels")
    while True:
        near = both.join(labels, both["b"] == labels["topic_id"]).groupBy(F.col("a").alias("topic_id")).agg(F.min("component").alias("near"))
        after = kept(labels.join(near, "topic_id").select("topic_id", F.col("component").alias("was"), F.least("component", "near").alias("component")), "component-labels")
        forget(labels)
        if after.where("was <> component").isEmpty():
            forget(both)
            return after.drop("was")
        labels = after


def path_topics(edges: DataFrame, side: str, include_pivot: bool = False) -> DataFrame:
    """pivot, beta_idx, topic_id: the topics of a pivot's future (targets) or past (sources), without the pivot or with it."""
    end = F.col("y" if side == "future" else "x")
    topic = F.explode(F.array(end, F.col("pivot"))) if include_pivot else end
    return edges.select("pivot", "beta_idx", topic.alias("topic_id")).distinct()


def spectrum(levels: DataFrame) -> DataFrame:
    """pivot, beta: the similarities of all edges of the pivot's history."""
    return levels.select("pivot", F.col("rs").alias("beta")).distinct()


def distinct_histories(levels: DataFrame) -> DataFrame:
    """pivot, n_histories, spectrum_size: histories change at levels, and every level is a similarity of the spectrum."""
    return levels.groupBy("pivot").agg(F.count_distinct("level").alias("n_histories"), F.count_distinct("rs").alias("spectrum_size"))


def replicated(graph: DataFrame, copies: int) -> DataFrame:
    """Disjoint copies of a graph; a copy's ids lie above the local ids of the one before."""
    shift = F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("_c")
    move = lambda c: (F.col(c) + F.col("_c").cast("long") * 100_000).alias(c)
    return graph.select("t1", "t2", "sim", shift).select(move("t1"), move("t2"), "sim")
