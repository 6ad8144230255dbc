"""Reachability in the evolution graph for a family of thresholds: baseline, incremental and single-pass methods.

All paths between two topics have one length, the difference of their periods, so a pair's distance is never carried.
Each round is one job whose result is a table in the shared folder.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from time import monotonic

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evograph.operators import align
from evograph.operators.align import cut
from evograph.operators.topics import period_of
from evograph.sources.shared import counted, kept


@dataclass
class JoinLog:
    """One entry for each join of a closure: algorithm, threshold, round, rows found, seconds."""

    rows: list[tuple[str, float, int, int, float]] = field(default_factory=list)

    def add(self, algorithm: str, beta: float, turn: int, n: int, began: float) -> None:
        self.rows.append((algorithm, float(beta), turn, n, monotonic() - began))

    def joins(self) -> int:
        return len(self.rows)


def _hint(df: DataFrame, join: str) -> DataFrame:
    return df.hint({"broadcast": "broadcast", "shuffle": "shuffle_hash"}[join]) if join in ("broadcast", "shuffle") else df


def _followed(left: DataFrame, right: DataFrame, join: str = "auto") -> DataFrame:
    """Pairs of a path in `left` and one in `right` that starts where it ends."""
    r = right.select(F.col("t1").alias("_m"), F.col("t2").alias("_end"))
    return left.select("t1", F.col("t2").alias("_m")).join(_hint(r, join), "_m").select("t1", F.col("_end").alias("t2")).distinct()


def _distance(pairs: DataFrame) -> DataFrame:
    return pairs.withColumn("d", period_of(F.col("t2")) - period_of(F.col("t1")))


def _numbered(parts: list[tuple[int, DataFrame]]) -> DataFrame:
    out = None
    for i, part in parts:
        one = _distance(part.select("t1", "t2")).withColumn("beta_idx", F.lit(i))
        out = one if out is None else out.unionByName(one)
    return out


def _grow(algorithm: str, beta: float, known: DataFrame, frontier: DataFrame, steps: DataFrame, log: JoinLog, join: str, prune: bool) -> DataFrame:
    """`known` and all pairs that extending the frontier by steps, again and again, adds to it."""
    turn = 0
    while True:
        turn += 1
        began = monotonic()
        found = _followed(frontier, steps, join)
        # Without pruning, pairs that are known are found and carried again.
        fresh, n = counted(found.join(known, ["t1", "t2"], "left_anti") if prune else found, "closure-frontier")
        log.add(algorithm, beta, turn, n, began)
        if not n:
            return known
        known = known.unionByName(fresh) if prune else known.unionByName(fresh).distinct()
        frontier = fresh


def scratch(graph: DataFrame, betas: list[float], log: JoinLog | None = None, join: str = "auto") -> DataFrame:
    """The baseline: each threshold on its own, edges extended by edges until nothing is new. t1, t2, d, beta_idx."""
    log, parts = log if log is not None else JoinLog(), []
    for i, beta in enumerate(betas):
        edges = kept(cut(graph, beta).select("t1", "t2"), "closure-edges")
        parts.append((i, _grow("scratch", beta, edges, edges, edges, log, join, True)))
    return _numbered(parts)


def incremental(graph: DataFrame, betas: list[float], log: JoinLog | None = None, join: str = "auto", prune: bool = True) -> DataFrame:
    """From the highest threshold to the lowest, each closure from the one before it.

    Only edges between two thresholds are new. Such an edge, with or without an old path behind it, is a step; every new path is an old
    path or none, followed by steps. t1, t2, d, beta_idx.
    """
    log, parts = log if log is not None else JoinLog(), []
    name = "incremental" if prune else "incremental_unpruned"
    old, above = None, None
    for i in sorted(range(len(betas)), key=lambda j: -betas[j]):
        band = cut(graph, betas[i])
        band = kept((band if above is None else band.where(F.col("sim") < above)).select("t1", "t2"), "closure-band")
        if old is None:
            known = _grow(name, betas[i], band, band, band, log, join, prune)
        else:
            began = monotonic()
            steps, n = counted(band.unionByName(_followed(band, old, join)).distinct(), "closure-steps")
            log.add(name, betas[i], 0, n, began)
            start = old.unionByName(steps).distinct()
            known = _grow(name, betas[i], start, start, steps, log, join, prune) if n else old
        old = kept(known, "closure-known")
        above = betas[i]
        parts.append((i, old))
    return _numbered(parts)


def doubling(graph: DataFrame, beta: float, log: JoinLog | None = None) -> DataFrame:
    """One threshold by joining the closure with itself: paths double in length each round. t1, t2, d."""
    log = log if log is not None else JoinLog()
    known, n = counted(cut(graph, beta).select("t1", "t2"), "closure-edges")
    turn = 0
    while True:
        turn += 1
        began = monotonic()
        after, m = counted(known.unionByName(_followed(known, known)).distinct(), "closure-known")
        log.add("doubling", beta, turn, m - n, began)
        if m == n:
            return _distance(after)
        known, n = after, m


def vertex_messages(graph: DataFrame, beta: float) -> DataFrame:
    """One threshold in supersteps: topics pass on the sources that reached them, along their edges, one period at a time. t1, t2, d."""
    edges = kept(cut(graph, beta).select("t1", "t2"), "closure-edges")
    inbox = edges.select(F.col("t2").alias("at"), F.col("t1").alias("source"))
    seen = inbox
    while True:
        along = edges.select(F.col("t1").alias("at"), F.col("t2").alias("to"))
        sent = inbox.join(along, "at").select(F.col("to").alias("at"), "source").distinct()
        inbox = kept(sent, "closure-inbox")
        if inbox.isEmpty():
            return _distance(seen.select(F.col("source").alias("t1"), F.col("at").alias("t2")))
        seen = seen.unionByName(inbox)


def bottleneck(graph: DataFrame, min_beta: float, n_periods: int | None = None) -> DataFrame:
    """All thresholds at once: for each pair the highest threshold w at which it is connected. t1, t2, d, w.

    Hop d extends the pairs of distance d - 1 by the edges behind them and keeps the best of the weakest links. A pair is final when
    found, so there is no test against what is known; the number of joins is that of the periods, whatever the number of thresholds.
    """
    edges = cut(graph, min_beta).select("t1", "t2", F.col("sim").alias("w"))
    hop = kept(edges, "closure-hop")
    parts = [hop]
    step = hop.select(F.col("t1").alias("_m"), F.col("t2").alias("_end"), F.col("w").alias("_w"))
    while n_periods is None or len(parts) < n_periods - 1:
        found = hop.withColumnRenamed("t2", "_m").join(step, "_m").groupBy("t1", F.col("_end").alias("t2")).agg(F.max(F.least("w", "_w")).alias("w"))
        hop = kept(found, "closure-hop")
        if hop.isEmpty():
            break
        parts.append(hop)
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return _distance(out).select("t1", "t2", "d", "w")


def append_stage(closed: DataFrame, edges: DataFrame) -> DataFrame:
    """The single-pass closure after a further period: only pairs that end in it are new, so one join. closed: t1, t2, d, w."""
    step = edges.select(F.col("t1").alias("_m"), F.col("t2").alias("_end"), F.col("sim").alias("_w"))
    longer = closed.withColumnRenamed("t2", "_m").join(step, "_m").groupBy("t1", F.col("_end").alias("t2")).agg(F.max(F.least("w", "_w")).alias("w"))
    return closed.unionByName(_distance(edges.select("t1", "t2", F.col("sim").alias("w")).unionByName(longer)).select("t1", "t2", "d", "w"))


#: Rows of bits that are joined before what they give is looked at, at first and then.
FIRST_ROWS, MORE_ROWS = 64, 512


class _Reach:
    """What some of the topics reach, period by period, as bits, and how many pairs that are.

    Sources that reach the same topics of a period go on as one with their number: they reach the same ones from there.
    """

    def __init__(self) -> None:
        self.n, self.period = 0, None
        self.times = np.zeros(0, np.int64)  # how many sources each row stands for
        self.rows: dict[int, np.ndarray] = {}  # by block of the period that was reached: topics that are reached, packed
        self.sizes: dict[int, int] = {}
        self.new = 0

    def _settle(self) -> None:
        """Count what was reached, and join sources that reach the same."""
        if not self.rows:
            self.times = np.zeros(0, np.int64)
            return
        times = np.concatenate([self.times, np.ones(self.new, np.int64)])
        whole = np.ascontiguousarray(np.hstack([self.rows[j] for j in sorted(self.rows)]))
        reached = np.bitwise_count(whole).sum(1, dtype=np.int64)
        self.n += int((reached * times).sum())
        some = np.flatnonzero(reached)
        one, place = np.unique(whole[some].view(np.dtype((np.void, whole.shape[1]))).ravel(), return_index=True, return_inverse=True)[1:]
        self.times = np.bincount(place.ravel(), times[some], len(one)).astype(np.int64)
        self.rows = {j: rows[some[one]] for j, rows in self.rows.items()}

    def _turn(self, period: int) -> None:
        """The sources that reached each topic of the period the edges start at, most first, as rows of bits."""
        self._settle()
        if self.period is None or period != self.period + 1:
            self.times, self.rows = np.zeros(0, np.int64), {}
        turned = [np.packbits(np.unpackbits(self.rows[j], axis=1, count=self.sizes[j]).T, axis=1) for j in sorted(self.rows)]
        width = -(-len(self.times) // 64) * 8
        by_topic = np.vstack([np.pad(t, ((0, 0), (0, width - t.shape[1]))) for t in turned]) if len(self.times) else np.zeros((0, 0), np.uint8)
        self.by_topic = np.ascontiguousarray(by_topic).view(np.uint64) if width else by_topic
        self.order = np.argsort(-np.bitwise_count(self.by_topic).sum(1, dtype=np.int64), kind="stable") if width else None
        self.by_topic = self.by_topic[self.order] if width else self.by_topic
        self.all = np.pad(np.packbits(np.ones(len(self.times), np.uint8)), (0, width - -(-len(self.times) // 8))).view(np.uint64) if width else None
        self.period, self.rows, self.sizes, self.new = period, {}, {}, 0

    def _followed(self, edges: np.ndarray) -> np.ndarray:
        """The sources' rows over the block's topics: a topic is reached by those that reach a topic with an edge to it."""
        into, out = np.ascontiguousarray(edges[self.order].T), np.zeros((edges.shape[1], self.by_topic.shape[1]), np.uint64)
        for c, one in enumerate(into):
            first, step = 0, FIRST_ROWS
            at = np.flatnonzero(one)
            while first < len(at):
                out[c] |= np.bitwise_or.reduce(self.by_topic[at[first:first + step]], 0)
                first, step = first + step, MORE_ROWS
                if first < len(at) and (out[c] == self.all).all():
                    break
        return np.packbits(np.unpackbits(out.view(np.uint8), axis=1, count=len(self.times)).T, axis=1)

    def add(self, period: int, block: int, parts: dict[int, np.ndarray], own: list[int]) -> None:
        """The edges from all blocks of a period to a block of the next, in the order of periods; `own`: the blocks whose topics are sources here."""
        if period != self.period:
            self._turn(period)
        starts = [parts[i] for i in own if i in parts]
        self.sizes[block] = next(iter(parts.values())).shape[1]
        self.new = sum(len(e) for e in starts)
        rows = [np.packbits(e, axis=1) for e in starts]
        if len(self.times):
            rows.insert(0, self._followed(np.vstack([parts[i] for i in sorted(parts)])))
        self.rows[block] = np.vstack(rows) if rows else np.zeros((0, -(-self.sizes[block] // 8)), np.uint8)

    def total(self) -> int:
        self._settle()
        return self.n


def counted_by_blocks(weights: DataFrame, betas: list[float], block: int | None = None) -> DataFrame:
    """beta_idx, n: how many pairs of topics cosines of at least each threshold connect, without a row for a pair.

    Similarities are taken block by block, as by `align.cosine_blocks`, and kept as a bit for each pair and threshold. For each threshold a few tasks, each
    with its share of the topics as sources, then follow the bits from period to period, a block of topics at a time; a task holds the
    bits of its sources.
    """
    def meet(table: pa.Table) -> pa.Table:
        ids_a, ids_b, sim = align.block_cosines(*align.two(table))
        p, i, j = (table.column(c)[0].as_py() for c in ("_p", "_i", "_j"))
        rows = [{"_p": p, "_i": i, "_j": j, "beta_idx": k, "rows": len(ids_a), "columns": len(ids_b), "bits": np.packbits(~(sim < b)).tobytes()} for k, b in enumerate(betas) if sim.size]
        return pa.Table.from_pylist(rows, pa.schema([(c, pa.int32()) for c in ("_p", "_i", "_j", "beta_idx", "rows", "columns")] + [("bits", pa.binary())]))

    bits = kept(align.meetings(weights, block).groupBy("_p", "_i", "_j").applyInArrow(meet, "_p int, _i int, _j int, beta_idx int, rows int, columns int, bits binary"), "closure-bits")
    blocks = 1 + (bits.agg(F.max("_i")).first()[0] or 0)
    shares = min(blocks, -(-2 * weights.sparkSession.sparkContext.defaultParallelism // len(betas)))

    def follow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A partition holds one threshold and share of the sources.
        reach, at, parts, task = _Reach(), None, {}, None
        for batch in batches:
            p, i, j, rows, columns = (batch.column(c).to_numpy() for c in ("_p", "_i", "_j", "rows", "columns"))
            for r in range(batch.num_rows):
                task = task or (batch.column("beta_idx")[r].as_py(), batch.column("share")[r].as_py())
                if at != (now := (int(p[r]), int(j[r]))):
                    if parts:
                        reach.add(*at, parts, list(range(task[1], blocks, shares)))
                    at, parts = now, {}
                shape = int(rows[r]), int(columns[r])
                flat = np.unpackbits(np.frombuffer(batch.column("bits")[r].as_buffer(), np.uint8), count=shape[0] * shape[1])
                parts[int(i[r])] = flat.reshape(shape).view(bool)
        if parts:
            reach.add(*at, parts, list(range(task[1], blocks, shares)))
            yield pa.RecordBatch.from_pydict({"beta_idx": pa.array([task[0]], pa.int32()), "n": pa.array([reach.total()], pa.int64())})

    dealt = bits.withColumn("share", F.explode(F.sequence(F.lit(0), F.lit(shares - 1))))
    dealt = dealt.repartitionById(len(betas) * shares, (F.col("beta_idx") * shares + F.col("share")).cast("int")).sortWithinPartitions("_p", "_j", "_i")
    return dealt.mapInArrow(follow, "beta_idx int, n long").groupBy("beta_idx").agg(F.sum("n").alias("n")).where("n > 0")
