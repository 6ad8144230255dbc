"""Topics: weighted terms of one period. From groups of documents, from vectors, or by LDA."""

from __future__ import annotations

import itertools
import tempfile
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from evograph.schemas import PERIOD_BITS
from evograph.sources.shared import kept


def topic_id(period: Column, local: Column) -> Column:
    return F.shiftleft(period.cast("long"), PERIOD_BITS) + local.cast("long")


def period_of(topic: Column) -> Column:
    return F.shiftright(topic, PERIOD_BITS).cast("int")


def best_terms(weights: DataFrame, top: int) -> DataFrame:
    """topic_id, term, weight of the `top` heaviest terms of each topic, ties by term."""
    place = F.row_number().over(W.partitionBy("topic_id").orderBy(F.desc("weight"), "term"))
    return weights.withColumn("_r", place).where(F.col("_r") <= top).drop("_r")


def grouped(terms: DataFrame, local: Column, top: int = 30) -> DataFrame:
    """A topic for each period and group of documents: the sums of their terms' weights. terms: period, term, tf."""
    sums = terms.groupBy(topic_id(F.col("period"), local).alias("topic_id"), "term").agg(F.sum("tf").alias("weight"))
    return best_terms(sums, top)


def from_vectors(vectors: DataFrame, period: Column, local: Column) -> DataFrame:
    """Each vector is a topic over its dimensions; negative components are clipped."""
    one = vectors.select(topic_id(period, local).alias("topic_id"), F.posexplode("embedding").alias("i", "x"))
    return one.where("x > 0").select("topic_id", F.lpad(F.col("i").cast("string"), 3, "0").alias("term"), F.col("x").cast("double").alias("weight"))


def labelled(weights: DataFrame, k: int = 10) -> DataFrame:
    """topic_id, labels: the k heaviest terms, heaviest first, ties by term."""
    best = best_terms(weights, k).groupBy("topic_id").agg(F.array_sort(F.collect_list(F.struct((-F.col("weight")).alias("w"), "term"))).alias("_t"))
    return best.select("topic_id", F.transform("_t", lambda t: t["term"]).alias("labels"))


#: Terms of a vocabulary that is sent to all executors; a larger one is joined by a shuffle of the term counts.
SENT = 2_000_000


def of_vocabulary(terms: DataFrame, vocab: DataFrame) -> DataFrame:
    own = vocab.select("term")
    return terms.join(F.broadcast(own) if own.count() <= SENT else own, "term", "left_semi")


def lda(terms: DataFrame, vocab: DataFrame, k: int, max_iter: int = 10, seed: int = 1, optimizer: str = "variational", top: int = 30, parallel: int = 4) -> DataFrame:
    """LDA of each period. terms: doc_id, period, term, tf. topic_id, term, weight of the heaviest terms.

    A period's model is over those terms of the vocabulary that its documents hold: the others would gain nothing but their prior. By `lda_local`,
    which holds nothing on the driver, or by MLlib's "online" or "em" optimizer, several periods at a time. MLlib's models are on the driver: the
    terms times k are what has to fit there, whatever the number of documents.
    """
    known = of_vocabulary(terms, vocab)
    if optimizer == "variational":
        return kept(lda_local(known, k, max_iter, seed, top), "lda")
    return _mllib(known, k, max_iter, seed, optimizer, top, parallel)


def _mllib(known: DataFrame, k: int, max_iter: int, seed: int, optimizer: str, top: int, parallel: int) -> DataFrame:
    from pyspark.ml.clustering import LDA
    from pyspark.ml.feature import CountVectorizerModel

    docs = known.groupBy("doc_id", "period").agg(F.flatten(F.collect_list(F.array_repeat(F.col("term"), F.col("tf").cast("int")))).alias("words")).persist()
    periods = sorted(r["period"] for r in docs.select("period").distinct().collect())
    spark = known.sparkSession

    def one(period: int) -> list[tuple]:
        own = docs.where(F.col("period") == period)
        words = sorted(r["term"] for r in own.select(F.explode(F.array_distinct("words")).alias("term")).distinct().collect())
        vectors = CountVectorizerModel.from_vocabulary(words, inputCol="words", outputCol="features").transform(own).select("features").persist()
        fitted = LDA(k=k, maxIter=max_iter, seed=seed, optimizer=optimizer).fit(vectors)
        found = fitted.describeTopics(top)
        pairs = F.arrays_zip(F.col("termIndices").alias("i"), F.col("termWeights").alias("w"))
        rows = found.select(topic_id(F.lit(period), F.col("topic")).alias("topic_id"), F.explode(pairs).alias("p")).collect()  # k times top rows
        vectors.unpersist()
        return [(r["topic_id"], words[r["p"]["i"]], float(r["p"]["w"])) for r in rows]

    with ThreadPoolExecutor(parallel) as pool:
        rows = [r for part in pool.map(one, periods) for r in part]
    docs.unpersist()
    return spark.createDataFrame(rows, "topic_id long, term string, weight double")


#: Term counts of a period that one task may hold in files of its own, 20 bytes each.
LOCAL_ROWS = 1_000_000_000
#: Term counts that are encoded at a time, and cells (term counts times topics) that are worked on at a time.
ENCODED, CELLS = 250_000, 1_000_000
#: Updates of a document's topics for each round.
INNER = 4


def _digamma(x: np.ndarray) -> np.ndarray:
    """For x > 0: six steps up by the recurrence, their sum as one fraction, then the asymptotic series."""
    z, y = x * (x + 5), x + 6
    steps = (2 * x + 5) * ((3 * z + 20) * z + 24) / (z * (z + 4) * (z + 6))
    r = 1 / y
    q = r * r
    return np.log(y) - r / 2 - q * (1 / 12 - q * (1 / 120 - q / 252)) - steps


def _encoded(batches: Iterator[pa.RecordBatch], doc_to, word_to, count_to) -> pa.Array:
    """Writes the documents, the terms' numbers and the counts of the rows to files; the terms, in the order of their numbers."""
    words, waiting = pa.array([], pa.string()), []

    def flush() -> None:
        nonlocal words
        table = pa.Table.from_batches(waiting)
        term = table.column("term").combine_chunks().cast(pa.string())
        number = pc.index_in(term, words)
        if number.null_count:
            words = pa.concat_arrays([words, pc.unique(term.filter(pc.is_null(number)))])
            number = pc.index_in(term, words)
        table.column("doc_id").to_numpy().astype(np.int64).tofile(doc_to)
        number.to_numpy(zero_copy_only=False).astype(np.int32).tofile(word_to)
        table.column("tf").to_numpy().astype(np.float32).tofile(count_to)
        waiting.clear()

    for b in batches:
        waiting.append(b)
        if sum(x.num_rows for x in waiting) >= ENCODED:
            flush()
    if waiting:
        flush()
    return words


def _spread(shape: tuple[int, ...], kind: type) -> np.ndarray:
    """An array in a file of its own, which goes with it: its pages are the system's cache, not memory of the task."""
    if 0 in shape:
        return np.zeros(shape, kind)
    with tempfile.TemporaryFile() as f:
        return np.asarray(np.memmap(f, kind, "w+", shape=shape))


def _alike(sizes: np.ndarray, cells: int) -> Iterator[np.ndarray]:
    """The numbers of all items, those of one size together, so many that they have `cells` entries at most, or one."""
    order = np.argsort(sizes, kind="stable")
    edges = np.flatnonzero(np.diff(sizes[order])) + 1
    for low, high in itertools.pairwise([0, *edges.tolist(), len(order)] if len(order) else []):
        step = max(1, cells // max(1, int(sizes[order[low]])))
        for first in range(low, high, step):
            yield order[first:min(first + step, high)]


def _starts(doc: np.ndarray) -> np.ndarray:
    """Where each document's counts begin, and where the last one's end."""
    found = [np.zeros(min(1, len(doc)), np.int64)]
    for low in range(1, len(doc), CELLS):
        found.append(low + np.flatnonzero(doc[low:low + CELLS] != doc[low - 1:min(low + CELLS, len(doc)) - 1]))
    return np.concatenate([*found, [len(doc)]])


def _by_word(starts: np.ndarray, word: np.ndarray, n_words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts in the order of words: where each word's begin and the last one's end; of each its place and its document's number."""
    sizes, at = np.zeros(n_words, np.int64), int(starts[-1])
    for low in range(0, at, CELLS):
        sizes += np.bincount(word[low:low + CELLS], minlength=n_words)
    begins = np.concatenate([[0], np.cumsum(sizes)])
    place, doc = _spread((at,), np.int32), _spread((at,), np.int32)
    after = begins[:-1].copy()
    for low in range(0, at, CELLS):
        own = np.asarray(word[low:low + CELLS])
        order = np.argsort(own, kind="stable")
        words, first, n = np.unique(own[order], return_index=True, return_counts=True)
        to = np.arange(len(own)) + (after[words] - first).repeat(n)
        after[words] += n
        place[to] = low + order
        doc[to] = np.searchsorted(starts, low + order, "right") - 1
    return begins, place, doc


#: Smaller numbers are taken for zero: they have fewer digits, and processors take long for them.
LEAST = np.finfo(np.float32).tiny


def _exp_digamma(x: np.ndarray) -> np.ndarray:
    out = np.exp(_digamma(x))
    out[out < LEAST] = 0
    return out


def _variational(doc: np.ndarray, word: np.ndarray, count: np.ndarray, n_words: int, k: int, rounds: int, seed: int) -> np.ndarray:
    """Topics (words by k, above 0, not yet shares) of term counts sorted by document, by batch variational Bayes."""
    starts = _starts(doc)
    return _topics(starts, word, count, *_by_word(starts, word, n_words), k, rounds, seed)


def _topics(starts: np.ndarray, word: np.ndarray, count: np.ndarray, begins: np.ndarray, place: np.ndarray, doc: np.ndarray, k: int, rounds: int, seed: int) -> np.ndarray:
    """The same from `_starts` and `_by_word`.

    What grows with the input times k is in files: a table of words by k, one of documents by k, and a share for each count. A round goes over the
    documents, those with as many terms as each other together, and keeps their topics and shares; then over the words, those with as many documents
    as each other together, and puts the new row of each in place of the old one. Memory is a few arrays of CELLS.
    """
    rng, prior, word, count = np.random.default_rng(seed), np.float32(1.0 / k), np.asarray(word), np.asarray(count)
    n_words, n_docs = len(begins) - 1, len(starts) - 1
    part, cells = max(1, CELLS // 16 // k), max(1, CELLS // 4 // k)  # small enough for a processor's cache
    of_word, of_docs, share = _spread((n_words, k), np.float32), _spread((n_docs, k), np.float32), _spread((len(word),), np.float32)
    total = np.zeros(k)
    for low in range(0, n_words, part):
        new = rng.standard_gamma(100.0, (min(part, n_words - low), k), np.float32) / 100
        total += new.sum(0, dtype=np.float64)
        of_word[low:low + part] = _exp_digamma(new) if rounds else new
    for i in range(rounds):
        # The words' table lacks a factor for each topic; the documents' one has it.
        factor, total = np.exp(-_digamma(total)).astype(np.float32), np.zeros(k)
        for docs in _alike(np.diff(starts), cells):
            at = starts[docs, None] + np.arange(starts[docs[0] + 1] - starts[docs[0]])
            beta, c = np.take(of_word, word[at], 0), count[at]
            mine = np.ones((len(docs), k), np.float32)
            for _ in range(INNER):
                theta = np.exp(_digamma(mine) - _digamma(mine.sum(1, keepdims=True))) * factor
                theta[theta < LEAST] = 0
                s = c / (np.matmul(beta, theta[:, :, None])[:, :, 0] + np.float32(1e-30))
                mine = prior + theta * np.matmul(s[:, None, :], beta)[:, 0]
            share[at], of_docs[docs] = s, theta
        for words in _alike(np.diff(begins), cells):
            first, n = begins[words, None], int(begins[words[0] + 1] - begins[words[0]])
            found = np.zeros((len(words), k), np.float32)
            for low in range(0, n, cells):
                at = first + np.arange(low, min(low + cells, n))
                found += np.matmul(share[place[at]][:, None, :], np.take(of_docs, doc[at], 0))[:, 0]
            new = of_word[words] * found + prior
            total += new.sum(0, dtype=np.float64)
            of_word[words] = _exp_digamma(new) if i + 1 < rounds else new
    return of_word


def _best(table: np.ndarray, top: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of each column the rows of the `top` largest values, ties by row, those values and the sum of all, some rows at a time."""
    k = table.shape[1]
    rows, values, total, floor = np.zeros((0, k), np.int64), np.zeros((0, k)), np.zeros(k), np.full(k, -np.inf)
    step = max(top, CELLS // 4 // k)
    for low in range(0, len(table), step):
        own = table[low:low + step]
        total += own.sum(0, dtype=np.float64)
        new = np.flatnonzero((own > floor).any(1))
        rows = np.concatenate([rows, (low + new)[:, None].repeat(k, 1)])
        values = np.concatenate([values, own[new]])
        order = np.argsort(-values, 0, kind="stable")[:top]
        rows, values = np.take_along_axis(rows, order, 0), np.take_along_axis(values, order, 0)
        floor = values[-1] if len(values) == top else floor
    return rows, values, total


def _fitted(period: int, batches: Iterator[pa.RecordBatch], numbers: list[int], rounds: int, seed: int, top: int) -> Iterator[pa.RecordBatch]:
    with tempfile.TemporaryFile() as doc_to, tempfile.TemporaryFile() as word_to, tempfile.TemporaryFile() as count_to:
        words = _encoded(batches, doc_to, word_to, count_to)
        for f in (doc_to, word_to, count_to):
            f.flush()
        starts = _starts(np.memmap(doc_to, np.int64, "r"))
        doc_to.truncate(0)  # its bytes on disk are not needed any more
        word, count = np.memmap(word_to, np.int32, "r"), np.memmap(count_to, np.float32, "r")
        by_word = _by_word(starts, word, len(words))
        for k in numbers:
            best, values, total = _best(_topics(starts, word, count, *by_word, k, rounds, seed), top)
            for t in range(k):
                one = {"k": pa.array([k] * len(best), pa.int32()), "topic_id": pa.array([(period << PERIOD_BITS) + t] * len(best), pa.int64())}
                yield pa.RecordBatch.from_pydict(one | {"term": words.take(pa.array(best[:, t])), "weight": pa.array(values[:, t] / total[t], pa.float64())})


def lda_numbers(terms: DataFrame, numbers: list[int], rounds: int = 20, seed: int = 1, top: int = 30) -> DataFrame:
    """LDA with each period in one task, from all its term counts in every round, for several numbers of topics. k, topic_id, term, weight.

    terms: doc_id, period, term, tf, a row for each document and term of a period. A task streams its period into files of its own, which go when it
    ends, as are its tables of terms and of documents times k; in memory it has the period's terms. The size of periods is checked first.
    """
    sizes = {r["period"]: r["count"] for r in terms.groupBy("period").count().collect()}  # a row for each period
    if (most := max(sizes.values(), default=0)) > LOCAL_ROWS:
        raise ValueError(f"a period has {most} term counts; {LOCAL_ROWS} fit a task")
    places = {p: i for i, p in enumerate(sorted(sizes))}

    def fit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A partition holds one period.
        first = next((b for b in batches if b.num_rows), None)
        if first is not None:
            yield from _fitted(first.column("period")[0].as_py(), itertools.chain([first], batches), numbers, rounds, seed, top)

    place = F.element_at(F.create_map(*(F.lit(x) for p, i in places.items() for x in (p, i))), F.col("period")) if places else F.lit(0)
    # Rows of a period arrive in any order; sorted ones make reruns agree.
    own = terms.select("doc_id", "period", "term", "tf").repartitionById(max(1, len(places)), place.cast("int")).sortWithinPartitions("doc_id", "term")
    return own.mapInArrow(fit, "k int, topic_id long, term string, weight double")


def lda_local(terms: DataFrame, k: int, rounds: int = 20, seed: int = 1, top: int = 30) -> DataFrame:
    """`lda_numbers` for one number of topics. topic_id, term, weight."""
    return lda_numbers(terms, [k], rounds, seed, top).drop("k")
