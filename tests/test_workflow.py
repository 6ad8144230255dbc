from __future__ import annotations

from evograph.operators import topics
from evograph.plans import workflow
from evograph.plans.fixture import BETAS, TopicGraph
from evograph.sources import store, tables
from evograph.streaming import stream

SF = "/root/testdata/sf0.001"


def test_workflow_equals_the_shared_graph(spark):
    spec = workflow.PeriodSpec("pub_year", 1998, 3, 2, 10)
    made = workflow.generate(tables.documents(spark, SF).select("doc_id", "text", "pub_year", "source", "lang"), spec, BETAS, workflow.by_group(workflow.local_of("source")), lang="lang")
    g = TopicGraph.of(spark, SF)
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(made.graph) == rows(g.graph) and rows(made.future_metrics) == rows(g.future_metrics)
    assert rows(made.query().run("Live(>= 2)")) == rows(g.query.run("Live(>= 2)"))
    views = store.catalog(made)
    assert spark.sql("SELECT count(*) AS n FROM pivot_future").first().n == g.future.count() and views["evolution_graph"] == "t1, t2, sim"


def test_workflow_with_lda(spark):
    spec = workflow.PeriodSpec("pub_year", 1998, 10, 10, 2)
    made = workflow.generate(tables.documents(spark, SF), spec, [0.1, 0.3], workflow.by_lda(3, max_iter=2), min_df=8)
    assert {r.p for r in made.weights.select(topics.period_of(made.weights.topic_id).alias("p")).distinct().collect()} == {0, 1}


def test_store_and_exports(spark, tmp_path):
    g = TopicGraph.of(spark, SF)
    store.save(g.future, f"file://{tmp_path}/store", "future")
    back = store.load(spark, f"file://{tmp_path}/store", "future")
    assert back.count() == g.future.count()
    one = back.where("beta_idx = 3")
    assert "PartitionFilters: [isnotnull(beta_idx" in one._jdf.queryExecution().executedPlan().toString()
    edges = g.future.where("beta_idx = 5").select("x", "y", "rs").distinct()
    store.dot(edges, g.labels, f"file://{tmp_path}/dot")
    store.gexf(edges, g.labels, f"file://{tmp_path}/gexf")
    lines = [r.value for r in spark.read.text(f"file://{tmp_path}/dot").collect()]
    assert lines[0].startswith("digraph") and lines[-1] == "}" and sum("->" in x for x in lines) == edges.count()
    store.register(graph=g.graph)
    assert spark.sql("SELECT count(*) AS n FROM graph").first().n == g.graph.count()


def test_buckets_save_the_exchange(spark):
    g = TopicGraph.of(spark, SF)
    for name, df in (("fm", g.future_metrics), ("pm", g.past_metrics)):
        store.bucketed(df, f"bucketed_{name}", 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        both = spark.table("bucketed_fm").join(spark.table("bucketed_pm"), ["pivot", "beta_idx"])
        assert "Exchange" not in both._jdf.queryExecution().sparkPlan().toString() and both.count() > 0
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE bucketed_fm")
        spark.sql("DROP TABLE bucketed_pm")


def test_term_counts_run_as_a_stream_and_as_a_table(spark, tmp_path):
    events = tables.load(spark, SF, "events")
    source = spark.readStream.schema(events.schema).option("pathGlobFilter", "events.parquet").parquet(SF)
    q = stream.term_counts(source).writeStream.format("memory").queryName("terms").outputMode("complete").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("terms").groupBy().sum("tf").first()[0] == stream.hopping_periods(events).count()


def test_as_of_and_files(spark, tmp_path):
    from evograph.functions import periods

    times = spark.createDataFrame([(5,), (10,), (1,)], "time int")
    bounds = spark.createDataFrame([(0, 2), (1, 6)], "period int, start int")
    assert {r.time: r.period for r in periods.as_of(times, bounds).collect()} == {5: 0, 10: 1, 1: None}
    (tmp_path / "a.csv").write_text("doc_id,text\n1,hello\n")
    (tmp_path / "b.txt").write_text("whole\nfile")
    (tmp_path / "c.json").write_text('{"doc_id": 2, "text": "x"}\n')
    assert tables.files(spark, f"file://{tmp_path}/a.csv", "csv", "doc_id long, text string").first().text == "hello"
    assert tables.files(spark, f"file://{tmp_path}/b.txt", "text", "").first().text == "whole\nfile"
    assert tables.files(spark, f"file://{tmp_path}/c.json", "json", "doc_id long, text string").first().doc_id == 2
