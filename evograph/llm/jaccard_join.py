"""Size-aware heavy-light join of documents on the Jaccard similarity of their word shingles.

Documents with equal sets are one node. Small sets (up to a boundary size) meet on enumerated subsets: two sets of sizes a and b
reach the threshold if and only if they share a subset of a certain fixed size, so each lists its subsets of that size and equal
subsets are links without any further test. Larger sets meet in inverted lists. A set is entered there under its rarest
shingles only, as many as it may lack of a partner plus one. Rarity comes from counts of all shingles in a table of CELLS counters (a task's
stop at 255, and are summed over tasks), so its order may err but is the same for all sets, which is all that the join's exactness needs.
The boundary is where the estimated cost, keys listed against postings scanned, is least.

Lists too are light or heavy. Two entries are a pair; up to LIGHT entries give their pairs; both kinds are made distinct, then
bounded by sizes and by counts of shingles in CLASSES hash classes (their minima sum to a bound of the overlap; a count of 255 bounds nothing), and only then
checked on whole sets. The nodes of longer lists are dealt to buckets of bounded size; pairs of buckets
that occur in some list are checked with one matrix product each, and give a spanning forest of their links. The buckets
of a list are dealt to blocks and meet block by block, so that a list of any length is spread over tasks.

Rows reach Python in small Arrow batches, and what a worker keeps between them (counters, one byte for each cell, hashes of words) is some
50 MB, whatever the input.

Sets are recomputed from the texts of those nodes that some pair or bucket needs, and never stored for the rest.
Links join in components by minimum labels with pointer jumping.

Defined results: a null text and a text without words have no shingles, and link with nothing; repeated rows and ids are answered row by row;
an empty table gives an empty table; further columns are ignored. Shingles are compared as 64-bit hashes, sets as 128-bit hashes.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evograph.llm.common import forget, small_batches, written

CELLS = 1 << 24
CHUNKS = 64
CLASSES = 64
LIGHT = 32
BUCKET_NODES, BUCKET_SHINGLES = 256, 100_000
#: Buckets of a list that meet in one row.
MEETING = 32
#: Keys and what stands beside them take 40 bytes at most; so many are broadcast (20 MB), more are joined by a shuffle.
BROADCAST_KEYS = 500_000
LARGEST_SMALL = 40
MEMO = 100_000
#: Rows that a Python worker holds as objects at a time.
ROWS = 512

_K = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB], np.uint64)


class _WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > MEMO:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


_HASHES = _WordHashes()


def shingles(text: bytes, k: int) -> np.ndarray:
    """The set of a text's shingles, as ascending hashes. A-Z count as a-z; with fewer words than k all of them are one."""
    words = text.lower().split()
    if len(words) < k:
        return np.array([xxhash.xxh64_intdigest(b"\0".join(words), 1)] if words else [], np.uint64)
    h = np.fromiter(map(_HASHES.__getitem__, words), np.uint64, len(words))
    n = len(h) - k + 1
    z = np.zeros(n, np.uint64)
    for i in range(k):
        z = (z << np.uint64(21) | z >> np.uint64(43)) * _K[1] + h[i : i + n] * _K[0]
    z ^= z >> np.uint64(31)
    z *= _K[3]
    z ^= z >> np.uint64(29)
    z *= _K[4]
    z ^= z >> np.uint64(32)
    return np.unique(z)


def _name(z: np.ndarray) -> tuple[int, int]:
    d = np.frombuffer(xxhash.xxh3_128_digest(z.tobytes()), ">i8")
    return int(d[0]), int(d[1])


def least_overlap(a: int, b: int, percent: int) -> int:
    """The smallest overlap with which sets of these sizes link."""
    return -(-percent * (a + b) // (100 + percent))


def subset_classes(s: int, small: int, percent: int) -> list[tuple[int, int, int]]:
    """(a, b, overlap) of the pairs of sizes up to `small` in which a set of size s can link with a different set."""
    out = []
    for other in range(-(-percent * s // 100), min(small, 100 * s // percent) + 1):
        a, b = min(s, other), max(s, other)
        o = least_overlap(a, b, percent)
        if o <= a and not (a == b and o == a):
            out.append((a, b, o))
    return out


def prefix_length(s: int, percent: int) -> int:
    return s - -(-percent * s // 100) + 1


def boundary(sizes: dict[int, int], percent: int) -> int:
    """The size up to which subsets are listed. A posting moves once and is scanned; it counts as three keys."""
    def cost(x: int) -> int:
        keys = sum(c * sum(comb(s, o) for _, _, o in subset_classes(s, x, percent)) for s, c in sizes.items() if s <= x)
        return keys + sum(3 * c * prefix_length(s, percent) for s, c in sizes.items() if 100 * s >= percent * (x + 1))

    return min(range(LARGEST_SMALL + 1), key=lambda x: (cost(x), x))


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Arrow batches in small slices; at the end the worker, which waits for other tasks, gives its free memory back."""
    for batch in batches:
        for at in range(0, batch.num_rows, ROWS):
            yield batch.slice(at, ROWS)
    pa.default_memory_pool().release_unused()


def _texts(batch: pa.RecordBatch, name: str) -> list[bytes]:
    return [t or b"" for t in batch.column(name).cast(pa.binary()).to_pylist()]


def _members(k: int):
    """Pass 1: doc_id, hi, lo, n of each row; after the last row of a task its counters, in chunks, packed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells, seen = np.zeros(CELLS, np.uint8), False
        schema = pa.schema([("doc_id", pa.int64()), ("hi", pa.int64()), ("lo", pa.int64()), ("n", pa.int64()), ("chunk", pa.int32()), ("packed", pa.binary())])
        for batch in _slices(batches):
            his, los, ns, held = [], [], [], []
            for text in _texts(batch, "text"):
                z = shingles(text, k)
                hi, lo = _name(z)
                his.append(hi)
                los.append(lo)
                ns.append(len(z))
                held.append(z)
            if held:
                seen = True
                where, times = np.unique((np.concatenate(held) & np.uint64(CELLS - 1)).astype(np.int64), return_counts=True)
                cells[where] = np.minimum(cells[where] + times, 255)
                none = [None] * len(held)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), *(pa.array(c, f.type) for c, f in zip((his, los, ns, none, none), list(schema)[1:], strict=True))], schema=schema)
        if seen:
            for i, part in enumerate(np.split(cells, CHUNKS)):
                if part.any():
                    data = zlib.compress(part.tobytes(), 1)
                    yield pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip((None, None, None, None, i, data), schema, strict=True)], schema=schema)

    return run


def rarity(members: DataFrame) -> np.ndarray:
    """One byte for each cell: its count, above 64 on a logarithmic scale. A fixed size, whatever the input."""
    size = CELLS // CHUNKS

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # The rows of a chunk come one after another.
        at, held = None, np.zeros(size, np.int64)

        def out() -> pa.RecordBatch:
            level = np.where(held < 64, held, np.minimum(255, 64 + (np.log2(np.maximum(held, 64) / 64) * 12)))
            return pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([zlib.compress(level.astype(np.uint8).tobytes(), 1)], pa.binary())], names=["chunk", "packed"])

        for batch in _slices(batches):
            for chunk, data in zip(batch.column("chunk").to_pylist(), batch.column("packed").to_pylist(), strict=True):
                if chunk != at:
                    if at is not None:
                        yield out()
                    at, held = chunk, np.zeros(size, np.int64)
                held += np.frombuffer(zlib.decompress(data), np.uint8)
        if at is not None:
            yield out()

    with small_batches(members.sparkSession):
        rows = members.where(F.col("chunk").isNotNull()).select("chunk", "packed").repartition(CHUNKS, "chunk").sortWithinPartitions("chunk").mapInArrow(total, "chunk int, packed binary").collect()
    level = np.zeros((CHUNKS, size), np.uint8)
    for r in rows:
        level[r["chunk"]] = np.frombuffer(zlib.decompress(r["packed"]), np.uint8)
    return level.ravel()


def _entries(k: int, percent: int, small: int, packed: bytes):
    """Pass 2: hi, lo, text key, n, class counts, prefix and subset keys (with 1, 2 or 3: the smaller size, the larger, either)."""
    schema = pa.schema([("hi", pa.int64()), ("lo", pa.int64()), ("key", pa.int64()), ("n", pa.int64()), ("classes", pa.binary()), ("prefix", pa.list_(pa.int64())), ("subsets", pa.list_(pa.int64())), ("roles", pa.list_(pa.int8()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        level, seen = np.frombuffer(zlib.decompress(packed), np.uint8), set()
        for batch in _slices(batches):
            rows = []
            for text, key in zip(_texts(batch, "text"), batch.column("key").to_pylist(), strict=True):
                if key in seen:
                    continue
                if len(seen) < MEMO:  # saves work on copies only
                    seen.add(key)
                z = shingles(text, k)
                s = len(z)
                if not s:
                    continue
                prefix, subsets, roles = [], [], []
                if 100 * s >= percent * (small + 1):
                    order = np.lexsort((z, level[(z & np.uint64(CELLS - 1)).astype(np.int64)]))
                    prefix = z[order[: prefix_length(s, percent)]].view(np.int64)
                if s <= small:
                    for a, b, o in subset_classes(s, small, percent):
                        for kept in combinations(z.tolist(), o):
                            h = xxhash.xxh3_64_intdigest(np.array(kept, np.uint64).tobytes(), a * 1000 + b)
                            subsets.append(h - (1 << 64) if h >> 63 else h)
                            roles.append(3 if a == b else 1 if s == a else 2)
                classes = np.minimum(np.bincount((z >> np.uint64(58)).astype(np.int64), minlength=CLASSES), 255).astype(np.uint8).tobytes()
                rows.append((*_name(z), key, s, classes, prefix, subsets, roles))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return run


def _sets(k: int):
    """Pass 3: hi, lo, set of the texts that are asked for, a text once for each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = set()
        for batch in _slices(batches):
            rows = []
            for text, key in zip(_texts(batch, "text"), batch.column("key").to_pylist(), strict=True):
                if key not in seen:
                    seen.add(key)
                    z = shingles(text, k)
                    rows.append((*_name(z), z.tobytes()))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.binary()), strict=True)], names=["hi", "lo", "set"])

    return run


def _possible(percent: int):
    """Keeps pairs whose sizes and class counts allow a link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _slices(batches):
            if not batch.num_rows:
                continue
            a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, CLASSES).astype(np.int64) for c in ("ca", "cb"))
            n = batch.column("na").to_numpy() + batch.column("nb").to_numpy()
            most = np.where((a == 255) | (b == 255), 1 << 40, np.minimum(a, b)).sum(1)
            yield batch.filter(pa.array((100 + percent) * np.minimum(most, n) >= percent * n)).select(["a", "b"])

    return run


def _checked(percent: int):
    """Links among pairs with their sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _slices(batches):
            good = []
            for x, y in zip(batch.column("sa").to_pylist(), batch.column("sb").to_pylist(), strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                i = len(np.intersect1d(x, y, assume_unique=True))
                good.append(100 * i >= percent * (len(x) + len(y) - i))
            yield batch.filter(pa.array(good, pa.bool_())).select(["a", "b"])

    return run


def overlaps(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """The sizes of all intersections, by products of incidence matrices over stretches of the shared shingles."""
    both = [np.concatenate(x) if x else np.empty(0, np.uint64) for x in (left, right)]
    vocabulary = np.intersect1d(*both)
    out = np.zeros((len(left), len(right)), np.float32)
    where = []
    for sets, flat in zip((left, right), both, strict=True):
        row = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        place = np.searchsorted(vocabulary, flat)
        hit = place < len(vocabulary)
        hit[hit] = vocabulary[place[hit]] == flat[hit]
        where.append((row[hit], place[hit]))
    for at in range(0, len(vocabulary), 8192):
        m = []
        for sets, (row, place) in zip((left, right), where, strict=True):
            x = np.zeros((len(sets), min(8192, len(vocabulary) - at)), np.float32)
            inside = (place >= at) & (place < at + 8192)
            x[row[inside], place[inside] - at] = 1
            m.append(x)
        out += m[0] @ m[1].T
    return np.rint(out).astype(np.int64)


def _bucket_links(percent: int):
    """A spanning forest of the links between two buckets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        node = pa.struct([("hi", pa.int64()), ("lo", pa.int64())])
        for batch in _slices(batches):
            for r in range(batch.num_rows):
                (ids1, left), (ids2, right) = (([x["id"] for x in c], [np.frombuffer(x["set"], np.uint64) for x in c]) for c in (batch.column("b1")[r].as_py(), batch.column("b2")[r].as_py()))
                i = overlaps(left, right)
                n = np.array([len(x) for x in left])[:, None] + np.array([len(x) for x in right])[None, :]
                root = {}

                def find(x):
                    while root.get(x, x) != x:
                        x = root[x]
                    return x

                links = []
                for p, q in zip(*np.nonzero((100 + percent) * i >= percent * n), strict=True):
                    a, b = (ids1[p]["hi"], ids1[p]["lo"]), (ids2[q]["hi"], ids2[q]["lo"])
                    x, y = find(a), find(b)
                    if x != y:
                        root[max(x, y)] = min(x, y)
                        links.append((dict(zip(("hi", "lo"), a, strict=True)), dict(zip(("hi", "lo"), b, strict=True))))
                if links:
                    yield pa.RecordBatch.from_arrays([pa.array(c, node) for c in zip(*links, strict=True)], names=["a", "b"])

    return run


_NODE = "struct<hi:bigint,lo:bigint>"
_PAIR = f"a {_NODE}, b {_NODE}"


def checked_broadcast(table: DataFrame, most: int = BROADCAST_KEYS) -> DataFrame:
    return F.broadcast(table) if table.limit(most + 1).count() <= most else table


def bucket_meetings(present: DataFrame) -> DataFrame:
    """The pairs x <= y of buckets with a list in common. present: at, bucket, without repetitions.

    A list's buckets are dealt to blocks of about MEETING. A bucket goes to the row of each pair of blocks that has its own block
    in it, so a row holds two blocks at most, however long the list.
    """
    blocks = present.groupBy("at").agg(F.ceil(F.count("*") / MEETING).cast("int").alias("blocks"))
    placed = present.join(blocks, "at").withColumn("own", F.pmod(F.xxhash64("bucket"), F.col("blocks")).cast("int"))
    sent = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = sent.withColumns({"p": F.least("own", "other"), "q": F.greatest("own", "other")}).groupBy("at", "p", "q")
    side = lambda of: F.collect_list(F.when(F.col("own") == F.col(of), F.col("bucket")))
    rows = met.agg(side("p").alias("left"), side("q").alias("right"))
    pair = lambda x: lambda y: F.struct(F.least(x, y).alias("x"), F.greatest(x, y).alias("y"))
    return rows.select(F.explode(F.flatten(F.transform("left", lambda x: F.transform("right", pair(x))))).alias("m")).select("m.*").distinct()


def joined(docs: DataFrame, k: int = 3, percent: int = 90) -> tuple[DataFrame, DataFrame]:
    """(members, links): doc_id, hi, lo, n of every row, and links a, b between nodes (hi, lo) that span the components."""
    own = docs.select("doc_id", "text")
    members = written(own.mapInArrow(_members(k), "doc_id long, hi long, lo long, n long, chunk int, packed binary"), "join-members")
    packed = zlib.compress(rarity(members).tobytes(), 1)
    members = members.where("chunk IS NULL").drop("chunk", "packed")
    sizes = members.where(F.col("n").between(1, LARGEST_SMALL * 2)).groupBy("n").count().collect()
    small = boundary({r["n"]: r["count"] for r in sizes}, percent)

    keyed = own.where("text IS NOT NULL").select("text", F.xxhash64("text").alias("key"))
    entered = keyed.mapInArrow(_entries(k, percent, small, packed), "hi long, lo long, key long, n long, classes binary, prefix array<long>, subsets array<long>, roles array<tinyint>")
    made = [written(entered.dropDuplicates(["hi", "lo"]), "join-nodes")]
    nodes = made[0].withColumn("id", F.struct("hi", "lo"))

    # Small sets: every member of a class and subset links with the least of the other side.
    sub = nodes.select("id", F.explode(F.arrays_zip("subsets", "roles")).alias("s")).select("id", "s.subsets", "s.roles")
    least = lambda *roles: F.min(F.when(F.col("roles").isin(*roles), F.col("id")))
    sides = sub.groupBy("subsets").agg(least(1, 3).alias("one"), least(2, 3).alias("two")).where("one IS NOT NULL AND two IS NOT NULL")
    from_subsets = sub.join(sides, "subsets").select(F.col("id").alias("a"), F.when(F.col("roles") == 2, F.col("one")).otherwise(F.col("two")).alias("b")).where("a <> b").distinct()

    # Inverted lists.
    postings = nodes.select("id", F.explode("prefix").alias("at"))
    lists = written(postings.groupBy("at").agg(F.count("*").alias("c"), F.min("id").alias("first"), F.max("id").alias("last")).where("c > 1"), "join-lists")
    longer = lists.where("c > 2").select("at", "c", F.col("first").alias("hub"))
    entries = written(postings.join(checked_broadcast(longer), "at"), "join-entries")
    listed = entries.where(F.col("c") <= LIGHT).groupBy("at").agg(F.sort_array(F.collect_list("id")).alias("ids"))
    upto = F.transform(F.col("ids"), lambda x, i: F.transform(F.slice("ids", F.lit(1), i), lambda y: F.struct(y.alias("a"), x.alias("b"))))
    light = lists.where("c = 2").select(F.col("first").alias("a"), F.col("last").alias("b")).unionByName(listed.select(F.explode(F.flatten(upto)).alias("p")).select("p.*")).distinct()
    brief = lambda x: nodes.select(F.col("id").alias(x), F.col("n").alias(f"n{x}"), F.col("classes").alias(f"c{x}"))
    pairs = written(light.join(brief("a"), "a").join(brief("b"), "b").mapInArrow(_possible(percent), _PAIR), "join-pairs")

    # Heavy lists: a node's cluster is the least hub of its lists, dealt to buckets by a hash.
    heavy = entries.where(F.col("c") > LIGHT)
    cluster = heavy.groupBy("id").agg(F.min("hub").alias("cluster")).join(nodes.select("id", "n"), "id")
    scale = cluster.groupBy("cluster").agg(F.greatest(F.ceil(F.count("*") / BUCKET_NODES), F.ceil(F.sum("n") / BUCKET_SHINGLES)).alias("parts"))
    dealt = cluster.join(scale, "cluster").select("id", "cluster", F.pmod(F.xxhash64("id"), F.col("parts")).alias("part"))
    dealt = written(dealt.withColumn("bucket", F.struct("cluster", "part")).select("id", "bucket"), "join-buckets")
    present = written(heavy.select("at", "id").join(dealt, "id").select("at", "bucket").distinct(), "join-present")
    meetings = bucket_meetings(present)

    # Whole sets of what is left.
    asked = pairs.select(F.explode(F.array("a", "b")).alias("id")).unionByName(dealt.select("id")).distinct()
    keys = written(nodes.join(asked, "id").select("key").distinct(), "join-keys")
    sets = keyed.join(checked_broadcast(keys), "key", "left_semi").mapInArrow(_sets(k), "hi long, lo long, set binary")
    sets = written(sets.dropDuplicates(["hi", "lo"]).select(F.struct("hi", "lo").alias("id"), "set"), "join-sets")
    whole = lambda x: sets.select(F.col("id").alias(x), F.col("set").alias(f"s{x}"))
    from_pairs = pairs.join(whole("a"), "a").join(whole("b"), "b").mapInArrow(_checked(percent), _PAIR)
    buckets = dealt.join(sets, "id").groupBy("bucket").agg(F.collect_list(F.struct("id", "set")).alias("sets"))
    in_bucket = lambda x, y: buckets.select(F.col("bucket").alias(x), F.col("sets").alias(y))
    from_buckets = meetings.join(in_bucket("x", "b1"), "x").join(in_bucket("y", "b2"), "y").select("b1", "b2").mapInArrow(_bucket_links(percent), _PAIR)
    links = written(from_subsets.unionByName(from_pairs).unionByName(from_buckets), "join-links")
    forget(*made, lists, entries, pairs, dealt, present, keys, sets)
    return members, links


def components(links: DataFrame) -> DataFrame:
    """id, root of all nodes with links: minimum labels over neighbours, then over the labels' own labels, until none changes."""
    edges = written(links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "join-edges")
    labels = written(edges.groupBy(F.col("a").alias("id")).agg(F.least(F.col("id"), F.min("b")).alias("root")), "join-labels")
    while True:
        near = edges.join(labels.select(F.col("id").alias("b"), "root"), "b").groupBy(F.col("a").alias("id")).agg(F.min("root").alias("near"))
        better = labels.join(near, "id").select("id", "root", F.least("root", "near").alias("near"))
        jump = labels.select(F.col("id").alias("near"), F.col("root").alias("far"))
        after = written(better.join(jump, "near", "left").select("id", F.col("root").alias("was"), F.least("near", F.coalesce("far", "near")).alias("root")), "join-labels")
        forget(labels)
        if not after.where("was <> root").limit(1).count():
            forget(edges)
            return after
        labels = after


def classes(docs: DataFrame, k: int = 3, percent: int = 90) -> DataFrame:
    """doc_id, n_shingles, component_id of every row."""
    members, links = joined(docs, k, percent)
    named = components(links).select(F.col("id.hi").alias("hi"), F.col("id.lo").alias("lo"), "root")
    per_node = members.where("n > 0").groupBy("hi", "lo").agg(F.min("doc_id").alias("least")).join(named, ["hi", "lo"], "left")
    per_node = per_node.withColumn("root", F.coalesce("root", F.struct("hi", "lo")))
    # Kept, so that the join below has a plain exchange on either side, which Spark can split where one component is large.
    smallest = written(per_node.groupBy("root").agg(F.min("least").alias("component_id")), "join-smallest")
    answer = written(per_node.join(smallest, "root").select("hi", "lo", "component_id"), "join-components")
    out = members.join(answer, ["hi", "lo"], "left")
    own = F.when(F.col("n") == 0, F.col("doc_id")).otherwise(F.col("component_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), own.alias("component_id"))


def oracle(k: int = 3, percent: int = 90) -> str:
    """The contract's columns in DuckDB's SQL: all pairs that share a shingle. For small tables."""
    return rf"""
WITH RECURSIVE t AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(w[i:i + {k - 1}], ' ') AS g FROM t, unnest(range(1, greatest(len(w) - {k - 2}, 2))) AS r(i) WHERE len(w) > 0),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS MATERIALIZED (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * c >= {percent} * (a.n + b.n - c)),
e AS MATERIALIZED (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT x, y FROM e UNION SELECT r.x, e.y FROM r JOIN e ON r.y = e.x),
m AS (SELECT x AS doc_id, min(y) AS least FROM r GROUP BY 1)
SELECT t.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, least(t.doc_id, coalesce(m.least, t.doc_id)) AS component_id FROM t LEFT JOIN n ON n.doc_id = t.doc_id LEFT JOIN m ON m.doc_id = t.doc_id"""
