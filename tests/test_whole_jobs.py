"""Registered queries do what their method states in full."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from evograph.functions import text
from evograph.operators import diversity, topics
from evograph.plans import lang, registry
from evograph.plans.fixture import TopicGraph
from evograph.sources import shared, store
from evograph.streaming import stream

SF = "/root/testdata/sf0.001"


def test_lda_gets_the_whole_vocabulary(spark, monkeypatch):
    sf, seen = "/root/testdata/sf0.01", []

    def instead(terms, vocab, **_):
        seen.append(vocab.count())
        return spark.createDataFrame([(0, "a", 1.0)], "topic_id long, term string, weight double")

    monkeypatch.setattr(topics, "lda", instead)
    g = TopicGraph(spark, sf)
    assert g.lda_weights.count() == 1 and seen == [g.vocab.count()] and seen[0] > 2000


def test_number_of_topics_by_the_stated_test(spark):
    swept = spark.createDataFrame([(5, 0.3), (10, 0.04), (20, 0.049), (40, 0.05), (80, 0.5)], "k int, share double")
    assert diversity.choose(swept).first().k == 20
    # No number of sources meets it.
    assert entry.queries()["diversity_choose_k"](spark, SF).first().k is None


def test_sweep_runs_lda_for_each_number(spark):
    rows = registry.lda_sweep(TopicGraph.of(spark, SF), [2, 3], max_iter=1).collect()
    assert sorted(r.k for r in rows) == [2, 3] and all(0 <= r.share <= 1 for r in rows)


def test_each_closure_is_logged(spark, monkeypatch):
    monkeypatch.setattr(registry, "BETAS", [0.3, 0.5])
    log, found = registry.variant_log(TopicGraph.of(spark, SF))
    rows = log.collect()
    by = {n: [r for r in rows if r.algorithm == n] for n in ("scratch", "incremental", "incremental_unpruned", "doubling")}
    assert {n: len({r.beta for r in of}) for n, of in by.items()} == dict.fromkeys(by, 2)
    # Pairs that are known are found again without pruning.
    assert sum(r.n for r in by["incremental_unpruned"]) > sum(r.n for r in by["incremental"])
    assert len({r.n for r in found.groupBy("algorithm").agg(F.count("*").alias("n")).collect()}) == 1


def test_boundaries_are_found_by_halves(spark):
    g, probed = TopicGraph.of(spark, SF), []
    for text in ("Live(>= 2)", "Minus(Live(>= 2))", 'Stable("sch")', "Live(>= 99)"):
        e = lang.parse(text)
        ends = F.max if lang.kind(e) == lang.ANTI else F.min
        want = {(r.pivot, r.b) for r in g.query.run(e).groupBy("pivot").agg(ends("beta_idx").alias("b")).collect()}
        probed.clear()
        assert {tuple(r) for r in g.query.boundary(e, probed).collect()} == want
        assert len(probed) == 3 and sum(probed) < 0.9 * g.table.count()
    with pytest.raises(ValueError):
        g.query.boundary(lang.parse("Split(>= 2)"))


def test_published_kinds_are_not_all_sound():
    differ = {(a, b) for a in lang.KINDS for b in lang.KINDS if lang.published(a, b) != (lang.combine(a, b),) * 2}
    assert ("mono", "anti") in differ and ("mono", "mono") not in differ and ("anti", "static") not in differ


def test_static_filters_come_first_and_reach_the_scan(spark):
    e = lang.parse("Path(Live(>= 1)).Split(>= 2).Period(>= 3)")
    assert [type(x).__name__ for x in lang.conjuncts(e)] == ["Period", "Measure", "Path"]
    plan = TopicGraph.of(spark, SF).query.run("Split(>= 2).Period(>= 3)")._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(period,3)" in plan and plan.count(") Filter (") == 1 and "Exchange" not in plan


def test_side_holds_within_minus_but_not_within_path():
    assert lang.parse("Past.Minus(Live(>= 1))") == lang.Not(lang.Measure("live", ">=", 1.0, "past"))
    assert lang.parse("Past.Path(Live(>= 1))") == lang.Path(lang.Measure("live", ">=", 1.0, "future"), "past")


def test_labels_hold_no_stop_words(spark):
    labels = {x for r in TopicGraph.of(spark, SF).labels.collect() for x in r.labels}
    assert labels and not labels & set(text.ALL_STOP_WORDS)


def test_collocations(spark):
    docs = spark.createDataFrame([(i, ["big", "data", f"w{i % 5}", "data", f"w{i % 3}"]) for i in range(20)] + [(99, []), (98, ["one"])], "doc_id long, tokens array<string>")
    assert [r.bigram for r in text.collocations(docs, 20, 0.3).collect()] == ["big_data"]
    assert text.collocations(docs.where("size(tokens) < 2")).count() == 0
    terms = text.doc_terms(docs, (), text.collocations(docs, 20, 0.3))
    assert terms.where("term = 'big_data'").count() == 20


def test_repeated_events_are_dropped_within_the_watermark(spark, tmp_path):
    base = "2024-02-{:02d} 12:00:00"
    for i, rows in enumerate([[(1, 1), (2, 1)], [(2, 1), (3, 2)]]):
        spark.createDataFrame([(e, base.format(d)) for e, d in rows], "event_id long, t string").select("event_id", F.to_timestamp("t").alias("ts")).coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    source = spark.readStream.schema("event_id long, ts timestamp").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    q = stream.distinct_events(source, "5 days").writeStream.format("memory").queryName("once").outputMode("append").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted(r.event_id for r in spark.table("once").collect()) == [1, 2, 3]


def test_catalog_and_functions(spark, tmp_path):
    g = TopicGraph.of(spark, SF)
    store.functions(spark)
    g.graph.createOrReplaceTempView("evolution_graph")
    r = spark.sql("SELECT min(gap(t1, t2)) AS a, max(gap(t1, t2)) AS b, max(topic_period(t2)) AS p, max(topic_number(t1)) AS n FROM evolution_graph").first()
    assert (r.a, r.b, r.p) == (1, 1, 9) and r.n < 20
    g.docs.createOrReplaceTempView("archive")
    same = spark.sql("SELECT stems(term_list(text), lang) AS t, text, lang FROM archive").withColumn("u", text.stem(text.tokenize(F.col("text")), F.col("lang")))
    assert same.where("t <> u").count() == 0 and same.where("size(t) > 0").count() > 100
    store.save(g.graph, f"file://{tmp_path}/s", "graph", None)
    assert shared.stored_bytes(spark, f"file://{tmp_path}/s") > 1000


def test_kept_tables_can_be_forgotten(spark):
    df = shared.kept(spark.range(5), "short-lived")
    assert shared.stored_bytes(spark, df._evograph_folder) > 0
    shared.forget(df)
    with pytest.raises(Exception, match="FileNotFound"):
        shared.stored_bytes(spark, df._evograph_folder)


def test_grids_kinds_and_bounds_come_from_given_tables(spark):
    n = spark.read.parquet(f"{SF}/lineitem.parquet").count()
    made = {q: entry.queries()[q](spark, SF) for q in ("beta_grid", "mono_table", "mono_published", "size_bounds")}
    assert made["mono_published"].agg(F.sum("n")).first()[0] == n and made["mono_table"].agg(F.sum("n")).first()[0] == 13 * n
    assert [r.corpus for r in made["size_bounds"].orderBy("corpus").collect()] == ["A", "N", "R"]
    assert [r.beta_idx for r in made["beta_grid"].orderBy("beta_idx").collect()] == list(range(31)) and made["beta_grid"].agg(F.max("n")).first()[0] > 0
