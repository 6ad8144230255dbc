"""Stupid-backoff scores of documents under n-gram counts of their own corpus.

The score of a word is the relative frequency of its n-gram, or, where the corpus holds that n-gram less than `least` times, ALPHA
times the score with one word of context less; a single word has its share of all words. A document has the sum of the logs.

Relations are packed, as a row for each n-gram would outweigh the texts several times over. Documents that lie
together are a batch, kept compressed in the shared folder; n-grams have a part by a hash. The first pass explodes the batches: for each batch and part a row
with the sorted hashes and counts of the n-grams, delta-coded. Parts are the count tables: each sums its rows and answers every batch with
the counts of the batch's n-grams, in the order of their hashes. Last, each batch of documents joins its answers, and sums by document.
What moves is the compressed texts once and some bytes for each distinct n-gram of a batch, in proportion to the input.

Memory of a task: a batch of BATCH characters, or a part; the number of either follows the input.
n-grams are known by BITS bits of a hash: of N different n-grams a share of N / 2^48 meets another's count (one in 280,000 for a billion of them). More
bits, up to 64, are a parameter and cost a byte for eight of them and n-gram of a batch.

Defined results: a null or empty text has no words, score 0 and a null mean; repeated rows and ids are scored each; an empty table
gives an empty table; further columns are ignored. Words are runs of non-space characters, A-Z as a-z.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evograph.llm.common import n_words, written

#: Trigrams: two steps back.
ORDER = 3
ALPHA = 0.4
LEAST = 2
BATCH = 10_000_000
#: n-grams of a part, at most, counted with their repetitions.
PART = 3_000_000
BITS = 48
MEMO = 250_000


class _WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > MEMO:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word, 7)
        return h


_HASHES = _WordHashes()
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))


def ngrams(text: bytes, order: int, bits: int = BITS) -> list[np.ndarray]:
    """For n from 1 to order the hashes of the text's n-grams in their places."""
    words = text.lower().split()
    h = np.fromiter(map(_HASHES.__getitem__, words), np.uint64, len(words))
    out, run = [], np.zeros(len(h), np.uint64)
    for n in range(1, order + 1):
        k = max(0, len(h) - n + 1)
        run = (run[:k] << np.uint64(23) | run[:k] >> np.uint64(41)) * _B + h[len(h) - k :] * _A
        z = run ^ run >> np.uint64(30)
        z = z * _C
        out.append((z ^ z >> np.uint64(31)) >> np.uint64(64 - bits))
    return out


def _packed(values: np.ndarray) -> bytes:
    """Whole numbers by planes of bytes, as many as the largest needs; planes of low entropy shrink."""
    planes = values.astype("<u8").view(np.uint8).reshape(-1, 8).T
    width = max(1, (int(values.max(initial=0)).bit_length() + 7) // 8)
    parts = [planes[i].tobytes() for i in range(width)]
    # The lower planes of deltas are noise.
    return b"".join(len(c).to_bytes(4, "little") + c for c in (zlib.compress(p, 1 if i >= width - 2 else 0) for i, p in enumerate(parts)))


def _unpacked(data: bytes, n: int) -> np.ndarray:
    out, at, i = np.zeros((8, n), np.uint8), 0, 0
    while at < len(data):
        size = int.from_bytes(data[at : at + 4], "little")
        out[i] = np.frombuffer(zlib.decompress(data[at + 4 : at + 4 + size]), np.uint8)
        at, i = at + 4 + size, i + 1
    return np.ascontiguousarray(out.T).view("<u8").ravel()


def _every(texts: list[bytes], order: int, bits: int) -> tuple[np.ndarray, list[int]]:
    """The n-grams of all texts, one text after the other, and the texts' numbers of words.

    They go straight to their places in one array, whose unused end takes no memory: a text has no more words than half of its characters and one.
    """
    out, at, sizes = np.empty(order * sum(len(t) // 2 + 1 for t in texts), np.uint64), 0, []
    for t in texts:
        found = ngrams(t, order, bits)
        sizes.append(len(found[0]))
        for g in found:
            out[at : at + len(g)] = g
            at += len(g)
    return out[:at], sizes


def _dealt(grams: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray]:
    """The places of n-grams by part, and where each part's begin. Numbers of parts in two bytes are sorted by radix."""
    part = np.empty(len(grams), np.uint16 if parts <= 65536 else np.int64)
    for at in range(0, len(grams), 1 << 20):
        part[at : at + (1 << 20)] = grams[at : at + (1 << 20)] % np.uint64(parts)
    by = np.argsort(part, kind="stable")
    ends = np.zeros(parts + 1, np.int64)
    np.cumsum(np.bincount(part, minlength=parts), out=ends[1:])
    return by.astype(np.uint32) if len(by) < 1 << 32 else by, ends


def _ranked(grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each n-gram its place among the different ones in ascending order, and where the first of each stands."""
    order = np.argsort(grams)
    ascending = grams[order]
    fresh = np.empty(len(grams), bool)
    fresh[:1] = True
    np.not_equal(ascending[1:], ascending[:-1], out=fresh[1:])
    rank = np.empty(len(grams), np.int64)
    rank[order] = np.cumsum(fresh) - 1
    return rank, order[fresh]


def _texts(column) -> list[bytes]:
    return [t or b"" for t in column.cast(pa.binary()).to_pylist()]


_ASK = "batch long, part int, n int, grams binary, counts binary"


def _opened(blob: bytes) -> pa.Table:
    return pa.ipc.open_stream(blob).read_all()


def _asked(order: int, parts: int, bits: int):
    """The n-grams of each batch, by part."""
    schema = pa.schema([("batch", pa.int64()), ("part", pa.int32()), ("n", pa.int32()), ("grams", pa.binary()), ("counts", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for some in batches:
            for r in range(some.num_rows):
                batch = some.column("batch")[r].as_py()
                every, _ = _every(_opened(some.column("blob")[r].as_py()).column("text").to_pylist(), order, bits)
                every.sort()
                first = np.flatnonzero(np.concatenate([np.ones(min(1, len(every)), bool), every[1:] != every[:-1]]))
                grams = every[first]
                counts = np.diff(first, append=len(every)).view(np.uint64)
                del every, first
                by, ends = _dealt(grams, parts)
                rows = []
                for p in range(parts):
                    mine = by[ends[p] : ends[p + 1]]
                    if len(mine):
                        rows.append((batch, p, len(mine), _packed(np.diff(grams[mine] // np.uint64(parts), prepend=np.uint64(0))), _packed(counts[mine])))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
        pa.default_memory_pool().release_unused()

    return run


def _answered(parts: int):
    """For a part all of whose rows come together: the corpus' counts for each batch's n-grams, in ascending order."""
    schema = pa.schema([("batch", pa.int64()), ("part", pa.int32()), ("n", pa.int32()), ("counts", pa.binary())])

    def run(table: pa.Table) -> pa.Table:
        # A batch has one row for a part, with different n-grams in ascending order.
        names, sizes = table.column("batch").to_pylist(), table.column("n").to_pylist()
        grams = np.concatenate([np.cumsum(_unpacked(g, n)) for n, g in zip(sizes, table.column("grams").to_pylist(), strict=True)])
        rank, first = _ranked(grams)
        del grams
        total, at = np.zeros(len(first), np.int64), 0
        for n, c in zip(sizes, table.column("counts").to_pylist(), strict=True):
            total[rank[at : at + n]] += _unpacked(c, n).astype(np.int64)
            at += n
        rows, at, part = [], 0, table.column("part")[0].as_py()
        for b, n in zip(names, sizes, strict=True):
            rows.append((b, part, n, _packed(total[rank[at : at + n]].astype(np.uint64))))
            at += n
        return pa.table([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return run


_BLOB = "batch long, blob binary"


def _blobs(size: int):
    """Documents that lie together, about `size` characters of them, as one compressed Arrow table."""
    schema = pa.schema([("batch", pa.int64()), ("blob", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        options = pa.ipc.IpcWriteOptions(compression="zstd")
        ids, texts, held, k = [], [], 0, 0

        def out() -> pa.RecordBatch:
            table = pa.table({"doc_id": pa.array(ids, pa.int64()), "text": pa.array(texts, pa.binary())})
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, table.schema, options=options) as writer:
                writer.write_table(table)
            name = (TaskContext.get().partitionId() << 32) + k
            return pa.RecordBatch.from_arrays([pa.array([name], pa.int64()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], schema=schema)

        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                for doc_id, text in zip(part.column("doc_id").to_pylist(), _texts(part.column("text")), strict=True):
                    ids.append(doc_id)
                    texts.append(text)
                    held += len(text)
                    if held >= size:
                        yield out()
                        ids, texts, held, k = [], [], 0, k + 1
        if ids:
            yield out()

    return run


def _scored(order: int, parts: int, total: int, alpha: float, least: int, bits: int):
    schema = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("score", pa.float64())])

    def run(blobs: pa.Table, answers: pa.Table) -> pa.Table:
        # A batch has one blob.
        docs = _opened(blobs.column("blob")[0].as_py())
        every, sizes = _every(docs.column("text").to_pylist(), order, bits)
        by, at = _dealt(every, parts)
        counts = np.zeros(len(every), np.int64)
        for p, n, c in zip(*(answers.column(x).to_pylist() for x in ("part", "n", "counts")), strict=True):
            # A part's answers stand in the order of its n-grams.
            mine = by[at[p] : at[p + 1]]
            counts[mine] = _unpacked(c, n).astype(np.int64)[_ranked(every[mine])[0]]
        del every, by
        scores, at = [], 0
        for size in sizes:
            got = []
            for n in range(order):
                got.append(counts[at : at + max(0, size - n)])
                at += len(got[-1])
            value = got[0] / max(1, total)
            for n in range(2, order + 1):
                # An n-gram ends at place n - 1 or later; its context is the (n-1)-gram that ends one place before.
                c, context = got[n - 1], got[n - 2][: max(0, size - n + 1)]
                value[n - 1 :] = np.where(c >= least, c / np.maximum(context, 1), alpha * value[n - 1 :])
            scores.append(float(np.log(value).sum()) if size else 0.0)
        return pa.table([docs.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(scores, pa.float64())], schema=schema)

    return run


def scores(docs: DataFrame, order: int = ORDER, alpha: float = ALPHA, least: int = LEAST, batch: int = BATCH, bits: int = BITS) -> DataFrame:
    """doc_id, n_words, score (sum of natural logs) and mean_score of every row."""
    spark = docs.sparkSession
    own = docs.select("doc_id", "text")
    words = own.agg(F.sum(n_words(F.col("text")))).first()[0]
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), (words or 0) * order // PART)
    blobs = written(own.mapInArrow(_blobs(batch), _BLOB), "lm-batches")
    answers = blobs.mapInArrow(_asked(order, parts, bits), _ASK).groupBy("part").applyInArrow(_answered(parts), "batch long, part int, n int, counts binary")
    out = blobs.groupBy("batch").cogroup(answers.groupBy("batch")).applyInArrow(_scored(order, parts, words or 0, alpha, least, bits), "doc_id long, n_words long, score double")
    return out.withColumn("mean_score", F.when(F.col("n_words") > 0, F.col("score") / F.col("n_words")))


def oracle() -> str:
    """Bigram scores in DuckDB's SQL, to four digits."""
    return rf"""
WITH t AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
p AS MATERIALIZED (SELECT doc_id, i, w[i] AS one, CASE WHEN i > 1 THEN w[i - 1] END AS before FROM t, unnest(range(1, len(w) + 1)) AS r(i)),
u AS MATERIALIZED (SELECT one, count(*) AS c FROM p GROUP BY 1),
b AS MATERIALIZED (SELECT before, one, count(*) AS c FROM p WHERE before IS NOT NULL GROUP BY ALL),
s AS (SELECT p.doc_id, CASE WHEN b.c >= {LEAST} THEN ln(b.c / x.c) WHEN p.before IS NOT NULL THEN ln({ALPHA} * (u.c / (SELECT count(*) FROM p))) ELSE ln(u.c / (SELECT count(*) FROM p)) END AS v
    FROM p JOIN u ON u.one = p.one LEFT JOIN b ON b.before = p.before AND b.one = p.one LEFT JOIN u x ON x.one = p.before),
a AS (SELECT doc_id, sum(v) AS score, count(*) AS n FROM s GROUP BY 1)
SELECT t.doc_id, coalesce(n, 0)::BIGINT AS n_words, round(coalesce(score, 0), 4) AS score, round(score / n, 4) AS mean_score FROM t LEFT JOIN a ON a.doc_id = t.doc_id"""


def oracle_trigrams() -> str:
    """Trigram scores in DuckDB's SQL, to four digits."""
    return rf"""
WITH t AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
p AS MATERIALIZED (SELECT doc_id, w[i] AS one, CASE WHEN i > 1 THEN w[i - 1] END AS before, CASE WHEN i > 2 THEN w[i - 2] END AS first FROM t, unnest(range(1, len(w) + 1)) AS r(i)),
u AS MATERIALIZED (SELECT one, count(*) AS c FROM p GROUP BY 1),
b AS MATERIALIZED (SELECT before, one, count(*) AS c FROM p WHERE before IS NOT NULL GROUP BY ALL),
g AS MATERIALIZED (SELECT first, before, one, count(*) AS c FROM p WHERE first IS NOT NULL GROUP BY ALL),
s AS (SELECT p.doc_id, CASE WHEN g.c >= {LEAST} THEN ln(g.c / y.c) ELSE CASE WHEN p.first IS NOT NULL THEN ln({ALPHA}) ELSE 0 END
        + CASE WHEN b.c >= {LEAST} THEN ln(b.c / x.c) ELSE CASE WHEN p.before IS NOT NULL THEN ln({ALPHA}) ELSE 0 END + ln(u.c / (SELECT count(*) FROM p)) END END AS v
    FROM p JOIN u ON u.one = p.one LEFT JOIN b ON b.before = p.before AND b.one = p.one LEFT JOIN u x ON x.one = p.before
    LEFT JOIN g ON g.first = p.first AND g.before = p.before AND g.one = p.one LEFT JOIN b y ON y.before = p.first AND y.one = p.before),
a AS (SELECT doc_id, sum(v) AS score, count(*) AS n FROM s GROUP BY 1)
SELECT t.doc_id, coalesce(n, 0)::BIGINT AS n_words, round(coalesce(score, 0), 4) AS score, round(score / n, 4) AS mean_score FROM t LEFT JOIN a ON a.doc_id = t.doc_id"""
