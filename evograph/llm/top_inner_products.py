"""Exact top-k inner products: vectors by descending length, rotated partial sums, Cauchy-Schwarz bounds.

Components are integers, floor(64 x). The vectors are dealt out by ranges of descending length and packed in blocks of BLOCK
rows. Their Gram matrix (dimension squared numbers, whatever the input) gives an orthogonal rotation that puts
most of an inner product into its first few terms. A query starts with the k-th best score among the BLOCK
longest vectors as its threshold. In every other block it first drops all vectors that are too short
(length times the query's length is below the threshold), then those whose first HEAD rotated terms plus the product of the residual
lengths stay below it; only what is left is scored exactly, in integers. Bounds have a margin for rounding, and
ties with the threshold are kept, so nothing that belongs to the result is lost.

Blocks of queries meet blocks of vectors through an equi-join on a group number: the vectors move once, the (fewer)
queries once for each group. Queries are packed by length, too, and the join has a condition: a pair of blocks goes no
further if the longest vector of the one times the longest query of the other stays below every threshold of that block's queries. A task
holds one block of either and k results for each query.

Defined results: null vectors and vectors with null or non-finite components take no part; shorter vectors count as
padded with zeros; a row with the query's own id is never its candidate; repeated rows are candidates of their own and, as queries, answered
each; equal scores rank by smaller id; a query without candidates has no row; an empty table gives an empty table; scores beyond 64 bits saturate.
Null ids are never queries and rank last among ties. Further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from evograph.llm.common import written

BLOCK = 4096
QUERY_BLOCK = 512
HEAD = 16
#: Queries whose results a task gathers at a time.
HELD = 16 * QUERY_BLOCK
NO_ID = np.iinfo(np.int64).max

_BLOCK = "block long, n int, longest double, ids binary, vectors binary"


def vectors(table: DataFrame, vector: str = "embedding") -> DataFrame:
    """vec_id, v (integers as doubles) and norm2 of the rows that take part."""
    whole = F.col(vector).isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    df = table.where(F.coalesce(whole, F.lit(False)))
    df = df.select("vec_id", F.transform(vector, lambda x: F.floor(64 * x.cast("double")).cast("double")).alias("v"))
    return df.withColumn("norm2", F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))


def gram(vecs: DataFrame, dim: int) -> np.ndarray:
    """The sum of all outer products: dim squared numbers."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((dim, dim))
        for batch in batches:
            m = _matrix(batch.column(0), dim)
            total += m.T @ m
        yield pa.RecordBatch.from_pydict({"place": np.arange(dim * dim), "x": total.ravel()})

    rows = vecs.select("v").mapInArrow(partial, "place long, x double").groupBy("place").agg(F.sum("x").alias("x")).collect()
    out = np.zeros(dim * dim)
    for r in rows:
        out[r["place"]] = r["x"]
    return out.reshape(dim, dim)


def _matrix(lists: pa.Array, dim: int) -> np.ndarray:
    """A list column as rows of a matrix, padded with zeros."""
    out = np.zeros((len(lists), dim))
    sizes = lists.value_lengths().to_numpy(zero_copy_only=False)
    flat = lists.flatten().to_numpy(zero_copy_only=False)
    if len(flat) == len(lists) * dim:
        return flat.reshape(-1, dim).astype(float)
    out[np.arange(dim)[None, :] < sizes[:, None]] = flat
    return out


def _packed(size: int, dim: int):
    """A function for mapInArrow that packs (vec_id, v) in blocks of `size` rows, in the order they come."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        held, k = [], 0

        def block(ids: np.ndarray, m: np.ndarray) -> pa.RecordBatch:
            longest = float(np.sqrt((m * m).sum(1)).max())
            row = [[(TaskContext.get().partitionId() << 32) + k], [len(ids)], [longest], [ids.tobytes()], [m.tobytes()]]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(row, (pa.int64(), pa.int32(), pa.float64(), pa.binary(), pa.binary()), strict=True)], names=["block", "n", "longest", "ids", "vectors"])

        n = 0
        for batch in batches:
            held.append((batch.column(0).fill_null(NO_ID).to_numpy(zero_copy_only=False), _matrix(batch.column(1), dim)))
            n += len(held[-1][0])
            if n >= size:
                ids, m = (np.concatenate(x) for x in zip(*held, strict=True))
                whole = n - n % size
                for at in range(0, whole, size):
                    yield block(ids[at : at + size], m[at : at + size])
                    k += 1
                held, n = [(ids[whole:], m[whole:])], n - whole
        if n:
            yield block(*(np.concatenate(x) for x in zip(*held, strict=True)))

    return pack


def _exact(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Integer inner products. Doubles hold them exactly up to 2^53; beyond, whole numbers of any size, then cut to 64 bits."""
    if not len(c) or float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * q.shape[1] < 2**53:
        return (q @ c.T).astype(np.int64)
    exact = np.array([[int(x) for x in r] for r in q], object).dot(np.array([[int(x) for x in r] for r in c], object).T)
    return np.clip(exact, -(2**63), 2**63 - 1).astype(np.int64)


class _Best:
    """The k best of each query of a block so far, from a threshold on."""

    def __init__(self, q_ids: np.ndarray, q: np.ndarray, rotation: np.ndarray, k: int, least: np.ndarray | None = None) -> None:
        self.q_ids, self.q, self.rotation, self.k = q_ids, q, rotation, k
        self.least = np.full(len(q), -np.inf) if least is None else least.copy()
        turned = q @ rotation
        self.head = turned[:, :HEAD]
        self.rest, self.norm = (np.sqrt((x * x).sum(1)) for x in (turned[:, HEAD:], q))
        self.found = [(np.empty(0, np.int64), np.empty(0, np.int64)) for _ in q]

    def add(self, ids: np.ndarray, c: np.ndarray) -> None:
        """c: by descending length."""
        norm = np.sqrt((c * c).sum(1))
        slack = 1e-9 * (1 + self.norm * (norm[0] if len(norm) else 0.0))
        need = self.least - slack
        with np.errstate(divide="ignore", invalid="ignore"):
            shortest = np.where(need <= 0, -1.0, np.where(self.norm > 0, need / self.norm, np.inf))
        upto = int((norm >= shortest.min(initial=np.inf)).sum())
        ids, c = ids[:upto], c[:upto]
        if not upto:
            return
        turned = c @ self.rotation
        rest = np.sqrt((turned[:, HEAD:] ** 2).sum(1))
        possible = self.head @ turned[:, :HEAD].T + self.rest[:, None] * rest[None, :] >= need[:, None]
        columns = possible.any(0)
        ids, scores, possible = ids[columns], _exact(self.q, c[columns]), possible[:, columns]
        good = possible & (scores >= self.least[:, None]) & (ids[None, :] != self.q_ids[:, None])
        for i in np.flatnonzero(good.any(1)):
            new = np.flatnonzero(good[i])
            s, v = np.concatenate([self.found[i][0], scores[i, new]]), np.concatenate([self.found[i][1], ids[new]])
            order = np.lexsort((v, ~s))[: self.k]
            self.found[i] = s[order], v[order]
            if len(order) == self.k:
                self.least[i] = max(self.least[i], s[order[-1]])


def top(table: DataFrame, is_query: Column, k: int = 20, groups: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score of the k best candidates of each query."""
    spark = table.sparkSession
    vecs = written(vectors(table), "topk-vectors")
    dim = max(1, vecs.agg(F.max(F.size("v"))).first()[0] or 1)
    rotation = np.ascontiguousarray(np.linalg.eigh(gram(vecs, dim))[1][:, ::-1])
    order = F.col("norm2").desc(), F.col("vec_id")
    blocks = written(vecs.repartitionByRange(*order).sortWithinPartitions(*order).select("vec_id", "v").mapInArrow(_packed(BLOCK, dim), _BLOCK), "topk-blocks")
    # The longest vectors, as many as a block holds: blocks are smaller where there are more partitions than blocks' worth of rows.
    sizes = blocks.select("block", "n", "longest").orderBy(F.desc("longest"), "block").limit(BLOCK).collect()
    taken = [r["block"] for r, upto in zip(sizes, accumulate(r["n"] for r in sizes), strict=True) if upto <= max(BLOCK, sizes[0]["n"])]
    first = sorted(blocks.where(F.col("block").isin(taken)).select("longest", "block", "ids", "vectors").collect(), key=lambda r: (-r["longest"], r["block"])) if taken else []
    queries = vecs.where(F.coalesce(is_query & F.col("vec_id").isNotNull(), F.lit(False)))
    n = queries.count()
    by_length = queries.repartitionByRange(max(1, -(-n // QUERY_BLOCK)), *order).sortWithinPartitions(*order).select("vec_id", "v")
    packed = by_length.mapInArrow(_packed(QUERY_BLOCK, dim), _BLOCK)
    head_ids = np.concatenate([np.empty(0, np.int64), *(np.frombuffer(r["ids"], np.int64) for r in first)])
    head = np.concatenate([np.empty((0, dim)), *(np.frombuffer(r["vectors"]).reshape(-1, dim) for r in first)])

    def started(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Each block of queries with its thresholds."""
        for batch in batches:
            for r in batch.to_pylist():
                best = _Best(np.frombuffer(r["ids"], np.int64), np.frombuffer(r["vectors"]).reshape(-1, dim), rotation, k)
                best.add(head_ids, head)
                yield pa.RecordBatch.from_pydict({"q_block": [r["block"]], "q_ids": [r["ids"]], "q": [r["vectors"]], "least": [best.least.tobytes()], "q_longest": [r["longest"]], "lowest": [float(best.least.min())]})

    asked = written(packed.mapInArrow(started, "q_block long, q_ids binary, q binary, least binary, q_longest double, lowest double"), "topk-queries")
    groups = groups or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = blocks.select("ids", "vectors", "longest", F.pmod(F.xxhash64("block"), F.lit(groups)).alias("g")).repartition(groups, "g")
    spread = asked.withColumn("g", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(groups - 1).cast("long")))).repartition(groups, "g")

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        running: dict[int, _Best] = {}

        def out(q_block: int) -> pa.RecordBatch:
            best = running.pop(q_block)
            sizes = [len(s) for s, _ in best.found]
            return pa.RecordBatch.from_pydict({
                "q_block": np.full(sum(sizes), q_block), "q_row": np.repeat(np.arange(len(sizes), dtype=np.int32), sizes), "query_id": np.repeat(best.q_ids, sizes),
                "vec_id": np.concatenate([v for _, v in best.found]), "score": np.concatenate([s for s, _ in best.found])})

        for batch in batches:
            for r in batch.to_pylist():
                key = r["q_block"]
                if key not in running:
                    while running and sum(len(x.q) for x in running.values()) >= HELD:
                        yield out(next(iter(running)))
                    running[key] = _Best(np.frombuffer(r["q_ids"], np.int64), np.frombuffer(r["q"]).reshape(-1, dim), rotation, k, np.frombuffer(r["least"]))
                running[key].add(np.frombuffer(r["ids"], np.int64), np.frombuffer(r["vectors"]).reshape(-1, dim))
        for key in list(running):
            yield out(key)

    # The margin is that of the bounds within a block.
    reach = F.col("longest") * F.col("q_longest")
    met = dealt.join(spread, "g").where(reach >= F.col("lowest") - 1e-9 * (1 + reach)).select("ids", "vectors", "q_block", "q_ids", "q", "least")
    # Written, as it reads blocks of two megabytes: `written` sends a few of them to Python at a time.
    found = written(met.mapInArrow(scored, "q_block long, q_row int, query_id long, vec_id long, score long"), "topk-found")
    place = F.row_number().over(W.partitionBy("q_block", "q_row").orderBy(F.desc("score"), "vec_id"))
    best = found.withColumn("rank", place).where(F.col("rank") <= k)
    return best.select("query_id", "rank", F.when(F.col("vec_id") != int(NO_ID), F.col("vec_id")).alias("vec_id"), "score")


def oracle() -> str:
    return """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)) AS e FROM embeddings
    WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id AS vec_id, list_dot_product(q.e, c.e)::BIGINT AS score FROM v q, v c WHERE q.vec_id % 20 = 0 AND c.vec_id <> q.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM r WHERE rank <= 20"""
