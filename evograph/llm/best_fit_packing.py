"""Variable-capacity best-fit packing of documents in training sequences of several permitted lengths.

Documents longer than the largest capacity are cut in pieces of it and a rest. Pieces are dealt by a hash to groups of
about GROUP pieces, and each group is packed on its own: longest first, into the open bin, of whatever size, that leaves the
least room. Where none has room, a bin opens whose size costs least by token, for the tokens it can still hope to
get from its group; the cost of a sequence is its length, plus an overhead, plus a share that grows with the square (attention). At the end
every bin shrinks to the smallest permitted length that holds its contents. So all lengths compete in one pass
instead of packing each on its own.

Only lengths move; texts stay where they are. A group leaves a few half-empty bins at most, whatever the input's size.

Defined results: null and empty texts have no words and one row without a bin; repeated rows and ids are pieces of their own;
an empty table gives an empty table; further columns are ignored. Equal lengths are packed by id, then by their place in the
group. Reruns agree as long as ids differ.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evograph.llm.common import n_words, words, written

CAPACITIES = (256, 512, 1024, 2048, 4096)
GROUP = 20_000
OVERHEAD = 16
SQUARE = 1 / 32768

_OUT = "doc_id long, piece long, start long, length long, bin_id long, bin_capacity int, bin_offset long"


def sequence_cost(capacity: int) -> float:
    """What a sequence of this length costs, in tokens."""
    return capacity + OVERHEAD + SQUARE * capacity * capacity


def opened(length: int, left: int, capacities: tuple[int, ...]) -> int:
    """The size of a new bin for a piece, with `left` tokens of further pieces to come."""
    return min((c for c in capacities if c >= length), key=lambda c: (sequence_cost(c) / min(c, length + left), c))


def pack(lengths: list[int], capacities: tuple[int, ...] = CAPACITIES) -> list[tuple[int, int, int]]:
    """(bin, capacity, offset) of pieces given by descending length, each at most the largest capacity."""
    room: list[tuple[int, int]] = []  # (room left, bin) of open bins
    size: list[int] = []
    filled: list[int] = []
    place = []
    left = sum(lengths)
    for length in lengths:
        left -= length
        k = bisect_left(room, (length, -1))
        if k < len(room):
            free, b = room.pop(k)
        else:
            free, b = opened(length, left, capacities), len(size)
            size.append(free)
            filled.append(0)
        place.append((b, filled[b]))
        filled[b] += length
        if free > length:
            insort(room, (free - length, b))
    small = [min(c for c in capacities if c >= n) for n in filled]
    return [(b, small[b], at) for b, at in place]


def _group(capacities: tuple[int, ...]):
    def run(table: pa.Table) -> pa.Table:
        order = sorted(zip(*(table.column(c).to_pylist() for c in ("length", "doc_id", "piece", "start")), range(table.num_rows), strict=True), key=lambda r: (-r[0], r[1] is not None, r[1] or 0, r[2], r[4]))
        base = table.column("group")[0].as_py() << 32
        packed = pack([r[0] for r in order], capacities)
        columns = [[r[i] for r in order] for i in (1, 2, 3, 0)] + [[base + p[0] for p in packed], [p[1] for p in packed], [p[2] for p in packed]]
        types = [pa.int64()] * 5 + [pa.int32(), pa.int64()]
        return pa.table([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=[x.split()[0] for x in _OUT.split(", ")])

    return run


def packed(docs: DataFrame, capacities: tuple[int, ...] = CAPACITIES, group: int = GROUP) -> DataFrame:
    """doc_id, piece, start and length (in words), bin_id, bin_capacity, bin_offset of every piece."""
    top = max(capacities)
    sized = docs.select("doc_id", n_words(F.col("text")).alias("n"))
    starts = F.when(F.col("n") > 0, F.sequence(F.lit(0).cast("long"), F.col("n") - 1, F.lit(top).cast("long"))).otherwise(F.array(F.lit(0).cast("long")))
    pieces = sized.select("doc_id", "n", F.posexplode(starts).alias("piece", "start"))
    pieces = written(pieces.select("doc_id", F.col("piece").cast("long").alias("piece"), "start", F.least(F.col("n") - F.col("start"), F.lit(top).cast("long")).alias("length")), "pack-pieces")
    groups = max(1, -(-pieces.count() // group))
    # Rows with one id would share a group; a row's place in its file tells them apart and stays the same, as the table is written.
    dealt = pieces.where("length > 0").withColumn("group", F.pmod(F.xxhash64("doc_id", "piece", F.monotonically_increasing_id()), F.lit(groups)))
    filled = dealt.groupBy("group").applyInArrow(_group(tuple(sorted(capacities))), _OUT)
    empty = pieces.where("length = 0").select("doc_id", "piece", "start", "length", *(F.lit(None).cast(t).alias(c) for c, t in (("bin_id", "long"), ("bin_capacity", "int"), ("bin_offset", "long"))))
    return filled.unionByName(empty)


def sequences(docs: DataFrame, capacities: tuple[int, ...] = CAPACITIES, group: int = GROUP) -> DataFrame:
    """bin_id, bin_capacity, n_words, text: the packed sequences themselves, words parted by one blank, in the order of their offsets.

    Rows are known by their place in a written table, so repeated ids are documents of their own. Texts move twice, cut in pieces of a bin's size at most.
    Documents without words are in no sequence.
    """
    placed = written(docs.select(F.monotonically_increasing_id().alias("doc_id"), "text"), "pack-texts")
    where = packed(placed, capacities, group).where("bin_id IS NOT NULL")
    # A document of many pieces is cut once, in the task that holds it.
    cut = words(F.col("text"))
    top = F.lit(max(capacities))
    held = placed.withColumn("w", cut).select("doc_id", F.posexplode(F.transform(F.sequence(F.lit(0), F.greatest(F.size("w") - 1, F.lit(0)), top), lambda s: F.array_join(F.slice("w", s + 1, top), " "))).alias("piece", "said"))
    one = where.join(held.withColumn("piece", F.col("piece").cast("long")), ["doc_id", "piece"])
    inside = F.array_sort(F.collect_list(F.struct("bin_offset", "said")))
    out = one.groupBy("bin_id", "bin_capacity").agg(F.sum("length").alias("n_words"), inside.alias("parts"))
    return out.select("bin_id", "bin_capacity", "n_words", F.array_join(F.transform("parts", lambda p: p["said"]), " ").alias("text"))
