"""Text, periods, topics, alignment, diversity, streams, plans."""

from __future__ import annotations

import os
import tempfile
import tracemalloc

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from evograph.functions import periods, text
from evograph.operators import align, closure, diversity, topics
from evograph.plans import registry
from evograph.streaming import stream

SF = "/root/testdata/sf0.001"


def test_windows_that_hold_a_year(spark):
    rows = spark.createDataFrame([(y,) for y in (1997, 1998, 2000, 2001, 2017, 2018, None)], "y int")
    got = {r.y: r.p for r in rows.select("y", periods.containing(F.col("y"), 1998, 3, 2, 10).alias("p")).collect()}
    assert got[1997] == [] and got[1998] == [0] and got[2000] == [0, 1] and got[2001] == [1] and got[2017] == [9] and got[2018] == [9]


def test_terms(spark):
    df = spark.createDataFrame([(1, "Big Data, big DATA!", "en"), (2, None, "en"), (3, "", "fr")], "doc_id long, text string, lang string")
    rows = {r.doc_id: r for r in df.select("doc_id", text.normalize(F.col("text")).alias("n"), text.tokenize(F.col("text")).alias("t")).collect()}
    assert rows[1].n == "big data big data" and rows[1].t == ["big", "data", "big", "data"] and rows[3].t == []
    two = df.select("doc_id", text.tokenize(F.col("text")).alias("tokens"))
    assert {tuple(r) for r in text.frequent_bigrams(two, 2).collect()} == {("big_data", 2)}
    assert text.with_bigrams(two, text.frequent_bigrams(two, 2)).where("term = 'big_data'").count() == 2


def weights(spark):
    rows = [(0, "a", 3.0), (0, "b", 4.0), (1, "a", 1.0), (2**32, "a", 3.0), (2**32, "b", 4.0), (2**32 + 1, "c", 1.0), (2 * 2**32, "b", 1.0)]
    return spark.createDataFrame(rows, "topic_id long, term string, weight double")


def test_similarities(spark):
    sim = {(r.t1, r.t2): r.sim for r in align.cosine(weights(spark)).collect()}
    assert sim == {(0, 2**32): 1.0, (1, 2**32): 0.6, (2**32, 2 * 2**32): 0.8}
    assert {(r.t1, r.t2): r.sim for r in align.jaccard(weights(spark)).collect()}[1, 2**32] == 0.5
    assert {(r.t1, r.t2): r.sim for r in align.weighted_jaccard(weights(spark)).collect()} == {(0, 2**32): 1.0, (1, 2**32): 0.272727, (2**32, 2 * 2**32): 0.4}
    pairs = spark.createDataFrame([(1, 2**32), (0, 2 * 2**32), (1, 2 * 2**32)], "t1 long, t2 long")
    assert {(r.t1, r.t2): r.sim for r in align.cosine(weights(spark), pairs).collect()} == {(1, 2**32): 0.6, (0, 2 * 2**32): 0.8}
    assert {(r.t1, r.t2) for r in align.cosine(weights(spark), "all").collect()} == {(0, 2**32), (1, 2**32), (2**32, 2 * 2**32), (0, 2 * 2**32)}
    assert {(r.t1, r.t2): r.sim for r in align.bhattacharyya(weights(spark)).collect()}[0, 2**32] == pytest.approx(1)
    assert {(r.t1, r.t2) for r in align.cosine_from(weights(spark), 0.7).collect()} == {(0, 2**32), (2**32, 2 * 2**32)}


def test_diversity(spark):
    got = {r.period: (r.n_pairs, r.n_similar) for r in diversity.score(weights(spark)).collect()}
    assert got == {0: (1, 1), 1: (1, 0), 2: (0, 0)}
    assert diversity.choose(spark.createDataFrame([(5, 0.01), (10, 0.04), (20, 0.2)], "k int, share double")).first()[0] == 10


def test_lda_rows(spark):
    terms = spark.createDataFrame([(d, d % 2, f"w{(d * 3 + i) % 7}", 1 + i) for d in range(12) for i in range(3)], "doc_id long, period int, term string, tf long")
    found = topics.lda(terms, terms.select("term").distinct(), k=2, max_iter=3, top=3)
    assert found.select("topic_id").distinct().count() == 4 and found.where("weight < 0").count() == 0


@pytest.mark.parametrize("model", [lambda t: topics.lda_local(t, 2, top=4), lambda t: topics.lda(t, t.select("term").distinct(), 2, 80, optimizer="em", top=4)])
def test_lda_finds_planted_topics(spark, model):
    import random

    rng, sides = random.Random(1), (["a", "b", "c", "d"], ["p", "q", "r", "s"])
    rows = [(d, d % 3, w, rng.randint(3, 6)) for d in range(60) for w in sides[d % 2]]
    terms = spark.createDataFrame(rows, "doc_id long, period int, term string, tf long")
    found = model(terms).groupBy("topic_id").agg(F.array_sort(F.collect_list("term")).alias("t"), F.sum("weight").alias("s")).collect()
    assert len(found) == 6 and all(r.t in sides and 0.9 < r.s <= 1 + 1e-9 for r in found)


def test_local_lda_checks_the_size_of_periods(spark, monkeypatch):
    monkeypatch.setattr(topics, "LOCAL_ROWS", 2)
    with pytest.raises(ValueError):
        topics.lda_local(spark.createDataFrame([(i, 0, "a", 1) for i in range(3)], "doc_id long, period int, term string, tf long"), 2)


def test_late_events_are_dropped(spark, tmp_path):
    from pyspark.sql.streaming import StreamingQuery  # noqa: F401

    base = "2024-02-{:02d} 12:00:00"
    for i, days in enumerate([[1, 2], [10], [1], [11]]):
        spark.createDataFrame([(base.format(d), 1) for d in days], "t string, user_id long").select(F.to_timestamp("t").alias("ts"), "user_id").coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    rows = spark.readStream.schema("ts timestamp, user_id long").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    q = stream.period_counts(rows, "1 day").writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    closed = {str(r.window.start)[:10]: r.n for r in spark.table("late").collect()}
    assert sum(closed.values()) <= 4 and closed


def test_plans_push_down_and_have_no_product(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    plan = text.doc_terms(text.prepared(docs.withColumn("pub_year", F.lit(1)).where("doc_id > 5")))._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(doc_id), GreaterThan(doc_id,5)]" in plan and "CartesianProduct" not in plan and "Python" not in plan and "n_chars" not in plan.split("Physical Plan")[1]


def test_cosines_by_blocks_equal_those_by_terms(spark, monkeypatch):
    rng = np.random.default_rng(3)
    rows = [(p * 2**32 + i, f"t{t}", float(rng.random())) for p in (0, 1, 2, 4) for i in range(9) for t in rng.choice(12, 3, replace=False)]
    rows += [(2**32 + 50, "t1", float("nan")), (2**32 + 51, "t2", float("inf")), (2**32 + 51, "t3", 1.0), (2 * 2**32 + 52, "t3", float("inf")), (2 * 2**32 + 52, "t1", 0.5), (2**32 + 53, "none", 1.0)]
    weights = spark.createDataFrame(rows, "topic_id long, term string, weight double")
    shown = lambda df: sorted((r.t1, r.t2, str(r.sim)) for r in df.collect())
    monkeypatch.setattr(align, "WIDTH", 5)
    want = shown(align.cut(align.cosine(weights), 0.2))
    assert want and any(x[2] == "nan" for x in want)
    assert shown(align.cosine_blocks(weights, 0.2)) == shown(align.cosine_blocks(weights, 0.2, 4)) == want
    with pytest.raises(ValueError):
        align.cosine_blocks(weights, 0.0)


def test_vector_graph_makes_no_row_for_each_shared_term(spark):
    """A join on terms has some 16 rows for each pair of vectors."""
    plan = registry.QUERIES["vector_graph"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" not in plan and "BroadcastHashJoin" not in plan


def test_lda_streams_a_period_of_many_batches(spark, monkeypatch):
    """All terms and counts get there, whatever the batches; the largest period has no bound but its task's files."""
    doc = np.repeat(np.arange(40), 3)
    rows = [(int(d), 7, f"w{(d + i) % 11}", 1 + i) for i, d in enumerate(doc)]
    batches = [pa.RecordBatch.from_pylist([dict(zip(("doc_id", "period", "term", "tf"), r, strict=True)) for r in rows[i:i + 5]]) for i in range(0, len(rows), 5)]
    monkeypatch.setattr(topics, "ENCODED", 12)
    with open(os.devnull, "wb") as none, tempfile.TemporaryFile() as word_to, tempfile.TemporaryFile() as count_to:
        words = topics._encoded(iter(batches), none, word_to, count_to).to_pylist()
        for f in (word_to, count_to):
            f.seek(0)
        assert [words[i] for i in np.fromfile(word_to, np.int32)] == [r[2] for r in rows] and np.fromfile(count_to, np.float32).tolist() == [r[3] for r in rows]
    monkeypatch.setattr(topics, "CELLS", 64)  # several groups of documents
    parts = topics._variational(doc, np.array([words.index(r[2]) for r in rows]), np.array([r[3] for r in rows], "f"), len(words), 4, 3, 1)
    monkeypatch.setattr(topics, "CELLS", 10**6)
    whole = topics._variational(doc, np.array([words.index(r[2]) for r in rows]), np.array([r[3] for r in rows], "f"), len(words), 4, 3, 1)
    assert abs(parts.sum() - sum(r[3] for r in rows) - len(words)) < 1e-2 and abs(whole.sum() - parts.sum()) < 1e-2
    assert topics.LOCAL_ROWS >= 200_000_000


def test_lda_holds_no_table_of_terms_in_memory(monkeypatch):
    """Tables of terms and of documents times topics are in files; memory is what some groups of counts take."""
    rng = np.random.default_rng(2)
    doc, word = np.arange(400).repeat(50), np.r_[np.arange(20_000, dtype=np.int32)]
    monkeypatch.setattr(topics, "CELLS", 40_000)
    tracemalloc.start()
    try:
        found = topics._variational(doc, rng.permutation(word), np.ones(len(doc), "f"), len(word), 150, 2, 1)
        most = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert most < found.nbytes / 2 and abs(found.sum(dtype=float) - len(doc) - len(word)) < 1


@pytest.mark.parametrize("cells", [64, 10**6])
def test_lda_rounds_equal_plain_ones(monkeypatch, cells):
    """Document by document, in one table, as the method is stated; documents and terms of one size are taken together in the operator."""
    rng, k, n_words, rounds = np.random.default_rng(4), 3, 30, 4
    sizes = [1, 5, 5, 30, 2, 5, 1, 12]
    doc = np.arange(len(sizes)).repeat(sizes)
    word = np.concatenate([np.sort(rng.permutation(n_words)[:n]) for n in sizes]).astype(np.int32)
    count = rng.integers(1, 6, len(doc)).astype(np.float32)
    table = topics._variational(doc, word, count, n_words, k, 0, 1).astype(float)  # where it starts
    for _ in range(rounds):
        beta, found = np.exp(topics._digamma(table) - topics._digamma(table.sum(0))), np.zeros((n_words, k))
        for d in range(len(sizes)):
            w, c, of_doc = word[doc == d], count[doc == d], np.ones(k)
            for _ in range(topics.INNER):
                theta = np.exp(topics._digamma(of_doc) - topics._digamma(of_doc.sum()))
                share = c / (beta[w] @ theta)
                of_doc = 1 / k + theta * (share @ beta[w])
            found[w] += share[:, None] * theta
        table = 1 / k + beta * found
    monkeypatch.setattr(topics, "CELLS", cells)
    assert np.allclose(topics._variational(doc, word, count, n_words, k, rounds, 1), table, rtol=1e-3, atol=1e-4)
    rows, values, total = topics._best(table.round(1), 7)
    want = np.argsort(-table.round(1), 0, kind="stable")[:7]
    assert (rows == want).all() and (values == np.take_along_axis(table.round(1), want, 0)).all() and np.allclose(total, table.round(1).sum(0))


def test_lda_holds_no_model_on_the_driver(spark, monkeypatch):
    monkeypatch.setattr(topics, "_mllib", None)
    terms = spark.createDataFrame([(d, d % 2, f"w{(d * 3 + i) % 7}", 1 + i) for d in range(12) for i in range(3)], "doc_id long, period int, term string, tf long")
    found = topics.lda_numbers(terms, [2, 3], 2).groupBy("k", "topic_id").agg(F.sum("weight").alias("s"), F.count("*").alias("n")).collect()
    assert sorted(r.k for r in found) == [2] * 4 + [3] * 6 and all(r.s <= 1 + 1e-9 and r.n == 7 for r in found)
    assert topics.lda(terms, terms.select("term").distinct(), 2, 2).select("topic_id").distinct().count() == 4


def test_closure_counts_by_blocks_equal_the_single_pass(spark):
    rng = np.random.default_rng(5)
    rows = [(p * 2**32 + i, f"t{t}", float(rng.random())) for p in (0, 1, 2, 3, 5, 6) for i in range(12) for t in rng.choice(9, 3, replace=False)]
    weights, betas = spark.createDataFrame(rows, "topic_id long, term string, weight double"), [0.3, 0.7, 0.95]
    closed = align.cut_all(closure.bottleneck(align.cosine(weights), betas[0]), betas, "w")
    want = sorted((r.beta_idx, r["count"]) for r in closed.groupBy("beta_idx").count().collect())
    assert len(want) == 3 and want[0][1] > want[2][1]
    for block in (None, 5):
        assert sorted((r.beta_idx, r.n) for r in closure.counted_by_blocks(weights, betas, block).collect()) == want


def test_closure_counts_move_bits_once_for_each_share_of_the_sources(spark):
    """A join had the bits of all later periods once for each period and block that paths start in."""
    rows = [(p * 2**32 + i, f"t{i % 3}", 1.0) for p in range(4) for i in range(6)]
    found = closure.counted_by_blocks(spark.createDataFrame(rows, "topic_id long, term string, weight double"), [0.5], 2)
    assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString()
    assert [(r.beta_idx, r.n) for r in found.collect()] == [(0, 6 * 12)]


@pytest.mark.parametrize(("share", "first"), [(0.02, 64), (0.1, 2), (0.6, 1), (0.0, 1)])
def test_reach_equals_products_of_matrices(monkeypatch, share, first):
    """Blocks of any size, topics without edges, a period that is missing; sources that reach the same are one row."""
    monkeypatch.setattr(closure, "FIRST_ROWS", first)
    monkeypatch.setattr(closure, "MORE_ROWS", first + 1)
    rng, sizes = np.random.default_rng(6), [[70, 3], [1, 66], [80, 9], [20, 20], [5, 6], [40, 1]]  # topics of each period's blocks
    steps = {p: rng.random((sum(sizes[p]), sum(sizes[p + 1]))) < share for p in (0, 1, 2, 4)}
    want = 0
    for p in steps:
        reached, q = np.eye(sum(sizes[p]), dtype=int), p
        while q in steps:
            reached = (reached @ steps[q] > 0).astype(int)
            want, q = want + int(reached.sum()), q + 1
    shares = [closure._Reach(), closure._Reach()]
    for g, reach in enumerate(shares):
        for p, edges in steps.items():
            for j in range(2):
                to = edges[:, sum(sizes[p + 1][:j]):sum(sizes[p + 1][:j + 1])]
                reach.add(p, j, {i: to[sum(sizes[p][:i]):sum(sizes[p][:i + 1])] for i in range(2)}, [g])
    assert sum(r.total() for r in shares) == want and (want > 0) == (share > 0)
    whole = closure._Reach()
    for p in range(3):
        whole.add(p, 0, {0: np.ones((5, 5), bool)}, [0])
    assert whole.total() == 5 * 5 * 6 and whole.times.tolist() == [15]
