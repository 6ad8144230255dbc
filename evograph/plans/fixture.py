"""The derived tables that many queries share: the documents' topic graph, closed and measured. Made once for each application and path."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evograph.functions import periods, text
from evograph.operators import align, closure, labels, metrics, pivots, topics
from evograph.plans import lang
from evograph.sources import tables
from evograph.sources.shared import collected, kept

BETAS = align.grid(20, 80, 10)
START, LENGTH, STEP, COUNT = 1998, 3, 2, 10
TOP_TERMS, TOP_LABELS = 30, 10
LEAST_BIGRAM, LEAST_NPMI = 10, 0.3
LDA_TOPICS = 10


class TopicGraph:
    """Years of documents, topics by period and source, cosine graph, single-pass closure, pivot graphs, labels, measures."""

    _made: dict[tuple[str, str], TopicGraph] = {}

    def __init__(self, spark: SparkSession, sf_dir: str) -> None:
        self.spark, self.sf_dir = spark, sf_dir

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str) -> TopicGraph:
        key = (spark.sparkContext.applicationId, sf_dir)
        if key not in cls._made:
            cls._made[key] = cls(spark, sf_dir)
        return cls._made[key]

    @cached_property
    def docs(self) -> DataFrame:
        return tables.documents(self.spark, self.sf_dir)

    @cached_property
    def n_docs(self) -> int:
        return self.docs.count()

    @cached_property
    def tokens(self) -> DataFrame:
        return kept(text.prepared(self.docs), "tokens")

    @cached_property
    def bigrams(self) -> DataFrame:
        made = kept(text.collocations(self.tokens, LEAST_BIGRAM, LEAST_NPMI), "bigrams")
        collected(self.spark)
        return made

    @cached_property
    def terms(self) -> DataFrame:
        made = kept(text.doc_terms(self.tokens, kept=self.bigrams), "doc-terms")
        collected(self.spark)
        return made

    @cached_property
    def vocab(self) -> DataFrame:
        made = kept(text.vocabulary(self.terms, self.n_docs), "vocabulary")
        collected(self.spark)
        return made

    @cached_property
    def period_terms(self) -> DataFrame:
        known = self.terms.join(self.vocab.select("term"), "term", "left_semi")
        return self.dated(known)

    def dated(self, terms: DataFrame) -> DataFrame:
        return periods.assign(terms, "pub_year", START, LENGTH, STEP, COUNT)

    @cached_property
    def weights(self) -> DataFrame:
        return kept(topics.grouped(self.period_terms, F.substring("source", 4, 9).cast("long"), TOP_TERMS), "topics")

    @cached_property
    def lda_weights(self) -> DataFrame:
        """LDA_TOPICS topics of each period, over the whole vocabulary."""
        return topics.lda(self.dated(self.terms).select("doc_id", "period", "term", "tf"), self.vocab, k=LDA_TOPICS, max_iter=5)

    @cached_property
    def topics(self) -> DataFrame:
        return self.weights.select("topic_id").distinct()

    @cached_property
    def labels(self) -> DataFrame:
        return kept(topics.labelled(self.weights, TOP_LABELS), "labels")

    @cached_property
    def sim(self) -> DataFrame:
        """Of all pairs of periods: what the queries about similarities show. The pivots take `reached_sim`."""
        return kept(align.cosine(self.weights, "all"), "sim")

    @cached_property
    def graph(self) -> DataFrame:
        return kept(align.evolution_graph(align.cosine(self.weights)), "graph")

    @cached_property
    def reached_sim(self) -> DataFrame:
        """Of the pairs that the graph connects."""
        return kept(align.cosine(self.weights, self.closed.select("t1", "t2")), "reached-sim")

    @cached_property
    def closed(self) -> DataFrame:
        return kept(closure.bottleneck(self.graph, 0.0, COUNT), "closed")

    @cached_property
    def future_levels(self) -> DataFrame:
        return kept(pivots.future_levels(self.closed, self.graph, self.reached_sim), "future-levels")

    @cached_property
    def past_levels(self) -> DataFrame:
        return kept(pivots.past_levels(self.closed, self.graph, self.reached_sim), "past-levels")

    @cached_property
    def future(self) -> DataFrame:
        return kept(pivots.at_betas(self.future_levels, BETAS), "future")

    @cached_property
    def past(self) -> DataFrame:
        return kept(pivots.at_betas(self.past_levels, BETAS), "past")

    @cached_property
    def future_metrics(self) -> DataFrame:
        return kept(metrics.compute(self.future, "future"), "future-metrics")

    @cached_property
    def past_metrics(self) -> DataFrame:
        return kept(metrics.compute(self.past, "past"), "past-metrics")

    @cached_property
    def scopes(self) -> tuple[DataFrame, DataFrame]:
        return kept(labels.scope(self.future, self.labels, "future"), "labels-future"), kept(labels.scope(self.past, self.labels, "past"), "labels-past")

    @cached_property
    def classes(self) -> DataFrame:
        return kept(labels.classes(self.future, self.past, self.labels), "classes")

    @cached_property
    def table(self) -> DataFrame:
        return kept(lang.pivot_table(self.topics, self.labels, self.classes, self.future_metrics, self.past_metrics, self.scopes), "pivots")

    @cached_property
    def query(self) -> lang.Query:
        return lang.Query(self.table, self.closed, BETAS)
