"""The whole way from a time-stamped corpus to labelled and measured pivot graphs."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evograph.functions import periods, text
from evograph.operators import align, closure, labels, metrics, pivots, topics
from evograph.plans import lang
from evograph.schemas import GRAPH, require
from evograph.sources.shared import kept


@dataclass(frozen=True)
class PeriodSpec:
    time: str
    start: int
    length: int
    step: int
    count: int


@dataclass
class Archive:
    """What a workflow leaves: topics with labels, graph, closure, pivot graphs, classes and measures."""

    weights: DataFrame
    labels: DataFrame
    graph: DataFrame
    closed: DataFrame
    future: DataFrame
    past: DataFrame
    classes: DataFrame
    future_metrics: DataFrame
    past_metrics: DataFrame
    betas: list[float]

    def query(self) -> lang.Query:
        table = lang.pivot_table(self.labels.select("topic_id"), self.labels, self.classes, self.future_metrics, self.past_metrics)
        return lang.Query(table, self.closed, self.betas)


def by_group(local) -> Callable[[DataFrame], DataFrame]:
    """A topic model that takes groups of documents as topics; local: their number as a column."""
    return lambda terms: topics.grouped(terms, local)


def by_lda(k: int, max_iter: int = 10, seed: int = 1) -> Callable[[DataFrame], DataFrame]:
    """LDA with k topics for each period."""
    return lambda terms: topics.lda(terms, terms.select("term").distinct(), k, max_iter, seed)


def by_local_lda(k: int, rounds: int = 20, seed: int = 1) -> Callable[[DataFrame], DataFrame]:
    """LDA with k topics for each period, a period in a task."""
    return lambda terms: topics.lda_local(terms, k, rounds, seed)


def generate(corpus: DataFrame, spec: PeriodSpec, betas: list[float], model: Callable[[DataFrame], DataFrame], similarity: Callable[..., DataFrame] = align.cosine,
             label_k: int = 10, min_df: int = 4, max_share: float = 0.25, keep: tuple[str, ...] = ("source",), lang: str | None = None,
             least_bigram: int = 10, min_npmi: float = 0.3) -> Archive:
    """corpus: doc_id, text, the time column and those to keep for the model. Any model of terms by period and any similarity of weights fit in.

    Texts lose their stop words, are stemmed by the language that the column `lang` names, and gain the bigrams whose words attract each other.
    Similarities are taken between neighbouring periods for the graph, and for the pairs that the graph connects for the pivots.
    """
    require(corpus, {"doc_id": "bigint", "text": "string"}, "corpus")
    columns = (spec.time, *keep)
    tokens = kept(text.prepared(corpus, columns, lang), "tokens")
    terms = kept(text.doc_terms(tokens, columns, text.collocations(tokens, least_bigram, min_npmi)), "terms")
    vocab = text.vocabulary(terms, corpus.count(), min_df, max_share).select("term")
    dated = periods.assign(terms.join(vocab, "term", "left_semi"), spec.time, spec.start, spec.length, spec.step, spec.count)
    weights = require(kept(model(dated), "topics"), {"topic_id": "bigint", "term": "string"}, "the model's topics")
    graph = require(kept(align.evolution_graph(similarity(weights)), "graph"), GRAPH, "the graph")
    closed = kept(closure.bottleneck(graph, min(betas), spec.count), "closed")
    sim = kept(similarity(weights, closed.select("t1", "t2")), "sim")
    reached = align.cut(graph, min(betas))
    future = kept(pivots.at_betas(pivots.future_levels(closed, reached, sim), betas), "future")
    past = kept(pivots.at_betas(pivots.past_levels(closed, reached, sim), betas), "past")
    named = kept(topics.labelled(weights, label_k), "labels")
    return Archive(weights, named, graph, closed, future, past, kept(labels.classes(future, past, named), "classes"), kept(metrics.compute(future, "future"), "fm"), kept(metrics.compute(past, "past"), "pm"), betas)


def local_of(column: str) -> Column:
    """The number at the end of a name such as src12."""
    return F.regexp_extract(column, "([0-9]+)$", 1).cast("long")
