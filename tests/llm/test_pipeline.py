"""The pipeline's stages, each held against a brute-force version on its own input; and the registered queries with SQL."""

from __future__ import annotations

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
import corpus_pipeline
from evograph.llm.common import written
from tests.llm.test_join_shards_chat import brute_classes
from tests.llm.test_packing_mix_quality import brute_taken
from tests.llm.test_pii import brute
from tests.llm.texts import ODD
from tests.test_entry import SF, duck, same  # noqa: F401


def test_stages(spark):
    given = written(spark.read.parquet(f"{SF}/documents.parquet"), "given")
    inputs = [given]
    for _, stage in corpus_pipeline.STAGES:
        inputs.append(written(stage(spark, inputs[-1], SF), "stage"))
    docs, good, single, masked, mixed, packed = inputs
    assert all(x.columns == docs.columns for x in inputs[:-1])
    rows = lambda df: [(r.doc_id, r.text, r.source) for r in df.collect()]
    assert 0 < good.count() < docs.count()
    groups = {}
    for (i, _, c), _ in brute_classes(rows(good), 5, 80).items():
        groups.setdefault(c, []).append(i)
    assert sorted(r.doc_id for r in single.collect()) == sorted(groups)
    before = {r.doc_id: r.text for r in single.collect()}
    for r in masked.collect():
        assert r.n_chars == len(r.text) and (not brute(before[r.doc_id]) or "<" in r.text) and not brute(r.text)
    sizes = brute_taken(rows(masked))
    taken = {r.source: r.n for r in mixed.groupBy("source").agg(F.sum(F.size(F.split(F.trim("text"), r"\s+"))).alias("n")).collect()}
    assert all(taken.get(s, 0) <= 2 * n for s, (n, _) in sizes.items())
    assert abs(sum(taken.values()) - sum(t for _, t in sizes.values())) < 0.1 * sum(t for _, t in sizes.values())
    assert packed.agg(F.sum("length")).first()[0] == sum(taken.values())


@pytest.mark.parametrize("rows", [ODD, []])
def test_stages_take_odd_documents(spark, rows):
    docs = spark.createDataFrame([(i, t, "en", s, 0 if t is None else len(t)) for i, t, s in rows], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, written(docs, "odd"), SF).count() <= max(3 * len(rows), 20)


def test_a_run_leaves_its_stages_only(spark):
    import os
    from pathlib import Path

    shared = Path(spark.conf.get("spark.checkpoint.dir").removeprefix("file://"))
    before = set(os.listdir(shared))
    rows = corpus_pipeline.run(spark, SF).count()
    left = sorted(x.rsplit("-", 1)[0] for x in set(os.listdir(shared)) - before)
    assert rows > 0 and left == sorted(f"pipeline-{n.replace(' ', '-')}" for n, _ in corpus_pipeline.STAGES)


def test_one_of_each_group_stays(spark):
    text = "the one and only text of this little group of copies in the table"
    docs = written(spark.createDataFrame([(2, text), (1, text), (1, text), (None, text), (7, None), (7, None)], "doc_id long, text string"), "copies")
    assert sorted((r.doc_id, r.text is None) for r in corpus_pipeline.near_duplicates(spark, docs, SF).collect()) == [(1, False), (7, True), (7, True)]


@pytest.mark.parametrize("name", ["_row", "row", "place", "group", "key", "size", "_size", "t", "bucket"])
def test_columns_of_any_name_pass_all_stages_but_the_last(spark, name):
    rows = [(i, f"the house number {i} of the town is on a hill and it was built with stone in the year {i * 37}", "en", f"s{i % 2}") for i in range(30)]
    docs = written(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").withColumn(name, F.lit("mine")), "clash")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = written(stage(spark, docs, SF), "clash")
        assert docs.columns == ["doc_id", "text", "lang", "source", name] and docs.where(F.col(name) == "mine").count() == docs.count() > 0


@pytest.mark.parametrize("name", [n for n in entry.queries() if (n.startswith("op") or n in ("pii_base", "secret_base")) and n in entry.oracle_sql()])
def test_query_equals_its_sql(spark, duck, name):  # noqa: F811
    df, found = entry.queries()[name](spark, SF), duck.sql(entry.oracle_sql()[name])
    cols = sorted(df.columns)
    assert cols == sorted(found.columns)
    place = [found.columns.index(c) for c in cols]
    assert sorted(tuple(same(v) for v in r) for r in df.select(*cols).collect()) == sorted(tuple(same(r[i]) for i in place) for r in found.fetchall())
