"""Counts of the documents' graph that FIXTURES.md states, the numbers of joins, and properties that have to hold on it."""

from __future__ import annotations

from pyspark.sql import functions as F

from evograph.operators import align, closure, pivots
from evograph.plans.fixture import BETAS, TopicGraph

SF = "/root/testdata/sf0.001"


def test_stated_counts(spark):
    g = TopicGraph.of(spark, SF)
    assert g.topics.count() == 119
    edges = {r.beta_idx: r["count"] for r in align.cut_all(g.graph, BETAS).groupBy("beta_idx").count().collect()}
    pairs = {r.beta_idx: r["count"] for r in align.cut_all(g.closed, BETAS, "w").groupBy("beta_idx").count().collect()}
    future = {r.beta_idx: r["count"] for r in g.future.groupBy("beta_idx").count().collect()}
    assert [(edges[i], pairs[i], future[i]) for i in (6, 3, 0)] == [(5, 5, 5), (25, 30, 30), (136, 735, 1051)]


def test_incremental_needs_fewer_joins(spark):
    g, base, less = TopicGraph.of(spark, SF), closure.JoinLog(), closure.JoinLog()
    closure.scratch(g.graph, BETAS, base)
    closure.incremental(g.graph, BETAS, less)
    # One join for each edge of a threshold's longest path; the incremental method reuses what higher thresholds found.
    assert (base.joins(), less.joins()) == (25, 23)


def test_properties(spark):
    g = TopicGraph.of(spark, SF)
    beta = (F.col("beta_idx") * 10 + 20) / 100
    m = g.future_metrics
    assert m.where((F.col("revol") > 1 - beta + 1e-6) | (F.col("split") < 1) | (F.col("conv") < 1) | (F.col("live") > 9)).count() == 0
    # A graph at a threshold is part of the graph at every lower one.
    high = g.future.where("beta_idx = 4").select("pivot", "x", "y")
    assert high.exceptAll(g.future.where("beta_idx = 2").select("pivot", "x", "y")).count() == 0
    # A topic is in another's future as often as that is in its past.
    f, p = pivots.path_topics(g.future, "future"), pivots.path_topics(g.past, "past")
    assert f.exceptAll(p.select(F.col("topic_id").alias("pivot"), "beta_idx", F.col("pivot").alias("topic_id"))).count() == 0
    assert pivots.distinct_histories(g.future_levels.unionByName(g.past_levels)).where("n_histories > spectrum_size").count() == 0


def test_pairs_do_not_depend_on_copies(spark):
    g = TopicGraph.of(spark, SF)
    strong = align.cut(g.graph, 0.5)
    assert closure.bottleneck(pivots.replicated(strong, 3), 0.5, 10).count() == 3 * closure.bottleneck(strong, 0.5, 10).count()
