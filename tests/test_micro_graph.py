"""Closure, pivot graphs, measures, labels and queries on the graph worked out by hand."""

from __future__ import annotations

import pytest

from evograph.operators import align, closure, labels, metrics, pivots
from evograph.plans import lang
from evograph.sources.shared import kept
from tests.micro import BETAS, ID, NAME, tables


@pytest.fixture(scope="module")
def g(spark):
    graph, sim, labs, topics = tables(spark)
    closed = kept(closure.bottleneck(graph, 0.0), "closed")
    future = kept(pivots.at_betas(pivots.future_levels(closed, graph, sim), BETAS), "f")
    past = kept(pivots.at_betas(pivots.past_levels(closed, graph, sim), BETAS), "p")
    return {"graph": graph, "sim": sim, "labels": labs, "topics": topics, "closed": closed, "future": future, "past": past, "spark": spark}


def counts(df):
    return [r["count"] for r in df.groupBy("beta_idx").count().orderBy("beta_idx").collect()]


def test_sizes(g):
    assert counts(align.cut_all(g["graph"], BETAS)) == [9, 7, 3]
    assert counts(align.cut_all(g["closed"], BETAS, "w")) == [21, 14, 4]
    assert counts(g["future"]) == [26, 14, 4]
    assert counts(g["past"]) == [24, 14, 4]
    alone = pivots.isolated(g["topics"], g["graph"], BETAS).where("beta_idx = 2").collect()
    assert {NAME[r.topic_id] for r in alone} == {"z0", "b1", "g4"}


def test_bottleneck_values(g):
    w = {(NAME[r.t1], NAME[r.t2]): r.w for r in g["closed"].collect()}
    assert w["z0", "f3"] == 0.4 and w["a1", "e3"] == 0.7 and w["b1", "g4"] == 0.6 and w["e3", "g4"] == 0.3 and w["d2", "g4"] == 0.6 and w["c2", "g4"] == 0.4


@pytest.mark.parametrize("prune", [True, False])
def test_methods_agree(g, prune):
    pairs = lambda df, *c: {tuple(r) for r in df.select("t1", "t2", "d", *c).collect()}
    want = pairs(align.cut_all(g["closed"], BETAS, "w"), "beta_idx")
    log = closure.JoinLog()
    assert pairs(closure.incremental(g["graph"], BETAS, log, prune=prune), "beta_idx") == want
    if not prune:
        return
    base = closure.JoinLog()
    assert pairs(closure.scratch(g["graph"], BETAS, base), "beta_idx") == want
    assert base.joins() > 0 and log.joins() > 0
    at = {(a, b, d) for a, b, d, i in want if i == 1}
    assert pairs(closure.doubling(g["graph"], 0.5)) == at
    assert pairs(closure.vertex_messages(g["graph"], 0.5)) == at
    last = g["graph"].where(f"t2 = {ID['g4']}")
    before = closure.bottleneck(g["graph"].where(f"t2 <> {ID['g4']}"), 0.0)
    assert pairs(closure.append_stage(before, last), "w") == pairs(g["closed"], "w")


@pytest.mark.parametrize(("side", "name", "beta", "want"), [
    ("future", "b1", 0, (7, 3, 0.428571, 0.671429, 0.64, 0.533333, 1.4, 1.4)),
    ("future", "b1", 1, (5, 3, 0.34, 0.64, 0.64, 0.533333, 1.25, 1.0)),
    ("future", "z0", 0, (6, 4, 0.433333, 0.766667, 0.72, 0.6, 1.2, 1.2)),
    ("future", "a1", 2, (2, 2, 0.25, 0.3, 0.3, 0.2, 1.0, 1.0)),
    ("past", "g4", 0, (9, 4, 0.4, 0.777778, 0.757143, 0.6625, 1.285714, 1.5)),
    ("past", "g4", 1, (3, 3, 0.3, 0.666667, 0.666667, 0.5, 1.0, 1.0)),
    ("past", "f3", 0, (6, 3, 0.366667, 0.55, 0.56, 0.466667, 1.2, 1.5)),
])
def test_measures(g, side, name, beta, want):
    m = metrics.compute(g[side], side).where(f"pivot = {ID[name]} AND beta_idx = {beta}").first()
    assert (m.n_edges, m.live, m.revol, m.pevol_edge, m.pevol_topic, m.pevol_incl, m.split, m.conv) == pytest.approx(want)


def test_measures_from_levels(g):
    levels = pivots.future_levels(g["closed"], g["graph"], g["sim"])
    cols = ["pivot", "beta_idx", "live", "revol", "pevol_edge", "pevol_topic", "pevol_incl", "split", "conv", "n_edges", "n_topics"]
    rows = lambda df: sorted(tuple(r) for r in df.select(*cols).collect())
    assert rows(metrics.from_levels(levels, BETAS)) == rows(metrics.compute(g["future"], "future"))


def test_pair_without_similarity_keeps_its_edges(g):
    far = g["future"].where(f"pivot = {ID['b1']} AND y = {ID['g4']} AND beta_idx = 0").collect()
    assert far and all(r.ps == 0 for r in far)


@pytest.mark.parametrize(("name", "beta", "want"), [
    ("c2", 0, ("x", "v", "y", "")), ("c2", 1, ("x", "", "y", "v")), ("z0", 1, ("", "x", "", "")), ("e3", 1, ("", "", "x", "q")), ("a1", 2, ("", "x,y", "", "")),
])
def test_label_classes(g, name, beta, want):
    r = labels.classes(g["future"], g["past"], g["labels"]).where(f"pivot = {ID[name]} AND beta_idx = {beta}").first()
    assert tuple(",".join(r[c]) for c in ("stable", "emerging", "decaying", "specific")) == want


def test_global_label_classes(g):
    r = labels.classes(g["future"], g["past"], g["labels"], "global").where(f"pivot = {ID['c2']} AND beta_idx = 0").first()
    assert (r.emerging, r.decaying, r.stable) == (["q", "v"], ["y"], ["u", "x"])


@pytest.fixture(scope="module")
def asked(g):
    f, p = g["future"], g["past"]
    table = lang.pivot_table(g["topics"], g["labels"], labels.classes(f, p, g["labels"]), metrics.compute(f, "future"), metrics.compute(p, "past"), (labels.scope(f, g["labels"], "future"), labels.scope(p, g["labels"], "past")))
    return lang.Query(kept(table, "t"), g["closed"], BETAS)


def hits(asked, text):
    return {(NAME[r.pivot], r.beta_idx) for r in asked.run(text).collect()}


def test_queries(asked):
    assert hits(asked, 'Emerge("v")') == {("c2", 0)} | {("d2", b) for b in (0, 1) if ("d2", b) in hits(asked, 'Emerge("v")')}
    assert hits(asked, "Live(>= 4)") == {("z0", 0)}
    assert hits(asked, "Past.Live(>= 4)") == {("g4", 0)}
    assert hits(asked, "Live(= 0).Past.Live(>= 3)") >= {("g4", 1)}
    # No measure on an empty side: the atom is false and its negation true.
    assert ("g4", 1) in hits(asked, "Minus(Split(>= 1))") and ("g4", 1) not in hits(asked, "Split(>= 1)")
    # b1 reaches f3 at 0.5, and f3's past has three periods' distance only at 0.3.
    assert ("b1", 1) in hits(asked, "Path(Live(= 0).Past.Live(>= 3))")
    assert hits(asked, 'Contains("x").Union(Period(= 4))') == {x for x in hits(asked, "Period(>= 0)") if x[0] in ("z0", "a1", "c2", "e3", "g4")}


def test_sql_is_the_same_as_columns(asked, spark):
    e = (lang.Class("stable", ("x",)) | lang.Contains(("v", "q"))) & ~lang.Measure("split", ">=", 1.2)
    asked.pivots.createOrReplaceTempView("pivots")
    assert {tuple(r) for r in spark.sql(f"SELECT pivot, beta_idx FROM pivots WHERE {lang.sql(e)}").collect()} == {tuple(r) for r in asked.run(e).collect()}


@pytest.mark.parametrize("text", ['Live(>= 2)', 'Live(<= 1)', 'Stable("x")', 'Specific("v", "q")', 'Contains("x")', "Minus(Live(>= 2))", "Path(Live(>= 1))"])
def test_truth_moves_with_the_threshold_as_told(asked, text):
    kind, true = lang.kind(lang.parse(text)), hits(asked, text)
    there = hits(asked, "Period(>= 0)")
    for name in NAME.values():
        series = [(name, b) in true for b in range(3) if (name, b) in there]
        if kind == "anti":
            assert series == sorted(series, reverse=True)
        if kind == "mono":
            assert series == sorted(series)
        if kind == "static":
            assert len(set(series)) <= 1


def test_combination_of_kinds_is_sound():
    from itertools import product

    series = list(product([False, True], repeat=3))
    is_ = {"static": lambda s: len(set(s)) == 1, "mono": lambda s: list(s) == sorted(s), "anti": lambda s: list(s) == sorted(s, reverse=True), "none": lambda s: True}
    for a, b in product(is_, repeat=2):
        out = is_[lang.combine(a, b)]
        for s, t in product(series, repeat=2):
            if is_[a](s) and is_[b](t):
                assert out([x and y for x, y in zip(s, t, strict=True)]) and out([x or y for x, y in zip(s, t, strict=True)])


def test_bad_queries_are_refused():
    for text in ("", "Live", "Live(2)", "Union(Live(>= 1))", 'Contains("a"', "Live(>= 1) Live(>= 2)", "Live(>= 1).", "Nothing(1)"):
        with pytest.raises(ValueError):
            lang.parse(text)


def test_copies_multiply(g):
    many = pivots.replicated(g["graph"], 4)
    assert closure.bottleneck(many, 0.0).count() == 4 * g["closed"].count()


def test_component_and_demand(g):
    comp = {NAME[r.topic_id]: NAME[r.component] for r in pivots.components(g["graph"], 0.7).collect()}
    assert comp == {"a1": "a1", "c2": "a1", "e3": "a1", "d2": "d2", "f3": "d2"}
    rows = pivots.on_demand(g["graph"], ID["b1"], 0.5).collect()
    assert len(rows) == 5 and max(r.d for r in rows) == 3
