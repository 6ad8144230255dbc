"""Mixing sources to target weights by Efraimidis-Spirakis sampling, in DataFrame operations alone.

Every document has an exponential key, -ln(u) / w, with u from a hash of its id and w its quality weight. A source
first takes its whole documents once for each complete epoch that its target holds; the rest of the budget takes
documents by ascending key. The prefix sum behind that is made in three steps: sums by bucket of the key (a few numbers for
each source), sums by part of the one bucket in which the budget ends, then the rows of the one part. So no task gets the rows of a source, and the
choice becomes a test of each row against its source's last key.

The document in which the budget ends is taken when that comes nearer to the target. Reruns agree: keys depend on ids and texts only.

Defined results: null and empty texts have size 0 and are taken 0 words; null sources form the last source; rows with
equal id and source have one key and go by their place in the table; an empty table gives an empty table; further columns pass through `mixed`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from evograph.llm.common import n_words, written

WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST_EPOCHS = 2
BUCKETS = 1024
LEAST_WEIGHT = 0.25
#: A table of sources is broadcast up to this many rows, each of a name and a few numbers.
BROADCAST_SOURCES = 10_000


def quality_weight(text: Column, size: Column) -> Column:
    """Between LEAST_WEIGHT and 1: nearer to 1, the nearer the mean word length with its space is to 6.5."""
    mean = F.length(F.coalesce(text, F.lit(""))) / F.greatest(size, F.lit(1))
    return F.greatest(F.lit(LEAST_WEIGHT), 1 / (1 + F.abs(mean - 6.5) / 4))


def keyed(docs: DataFrame, seed: int = 17) -> DataFrame:
    """doc_id, source, row (a struct of all columns), size, key and bucket of the documents.

    The uniform number is the first 48 bits of an MD5 sum, so that any engine finds the same. Buckets are equal steps of the chance that a key
    of the least weight is smaller: a key of a larger weight w is at most w / LEAST_WEIGHT times as dense there, so no bucket of the first
    level holds more than 1 / (LEAST_WEIGHT * BUCKETS) of a source's rows, nor one of the second more than that part of it.
    """
    u = (F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))), 1, 12), 16, 10).cast("long") + 0.5) / float(2**48)
    df = docs.select("doc_id", "source", F.struct(*docs.columns).alias("row"), n_words(F.col("text")).alias("size"), u.alias("u"), "text")
    df = df.withColumn("key", -F.log("u") / quality_weight(F.col("text"), F.col("size"))).drop("u", "text")
    return df.withColumn("bucket", F.least(F.floor((1 - F.exp(-LEAST_WEIGHT * F.col("key"))) * BUCKETS * BUCKETS), F.lit(BUCKETS * BUCKETS - 1)).cast("int"))


def targets(sizes: DataFrame) -> DataFrame:
    """Of (source, source_size) the target of each: what its weight gives it, at most MOST_EPOCHS times its size, the excess to the others.

    The table has one row for each source; its windows order sources, not documents.
    """
    by_name, by_ratio = W.orderBy(F.col("source").asc_nulls_last()), W.orderBy("_ratio", F.col("source").asc_nulls_last())
    place = (F.row_number().over(by_name) - 1) % len(WEIGHTS)
    df = sizes.withColumn("_w", F.element_at(F.array(*(F.lit(float(w)) for w in WEIGHTS)), place + 1))
    df = df.withColumn("_cap", F.lit(float(MOST_EPOCHS)) * F.col("source_size")).withColumn("_ratio", F.col("_cap") / F.col("_w"))
    everything = W.partitionBy().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    before = by_ratio.rowsBetween(W.unboundedPreceding, -1)
    df = df.withColumns({"_budget": F.lit(SHARE) * F.sum("source_size").over(everything), "_all_w": F.sum("_w").over(everything)})
    # In ascending order of cap over weight a source is capped if what is left after those before it would exceed its cap.
    level = (F.col("_budget") - F.coalesce(F.sum("_cap").over(before), F.lit(0.0))) / (F.col("_all_w") - F.coalesce(F.sum("_w").over(before), F.lit(0.0)))
    df = df.withColumn("_capped", level >= F.col("_ratio"))
    capped = lambda c: F.coalesce(F.sum(F.when(F.col("_capped"), F.col(c))).over(everything), F.lit(0.0))  # noqa: E731
    df = df.withColumns({"_cap_sum": capped("_cap"), "_w_sum": capped("_w")})
    level = (F.col("_budget") - F.col("_cap_sum")) / (F.col("_all_w") - F.col("_w_sum"))
    return df.select("source", "source_size", F.when(F.col("_capped"), F.col("_cap")).otherwise(F.col("_w") * level).alias("target"))


def _ending(sums: DataFrame, budgets: DataFrame) -> DataFrame:
    """For each source the bucket in which its budget ends, and what is left of the budget there. sums: s, b, n; budgets: s, left."""
    run = W.partitionBy("s").orderBy("b")
    before = sums.withColumn("before", F.sum("n").over(run) - F.col("n"))
    both = before.join(_small(budgets.select(F.col("s").alias("of"), "left")), F.col("s").eqNullSafe(F.col("of")))
    return both.where((F.col("before") <= F.col("left")) & (F.col("before") + F.col("n") > F.col("left"))).select("s", F.col("b").alias("ends"), (F.col("left") - F.col("before")).alias("left"))


def cutoffs(slim: DataFrame) -> DataFrame:
    """For each source its size, target, number of complete epochs and the last (key, id, place) of the fractional choice.

    slim: doc_id, source, size, key, bucket, place. The budget's end is sought in the sums of BUCKETS buckets, then in those of the BUCKETS parts
    of the bucket found, then among the rows of that part: a source of 10^11 rows leaves some 400,000 of them to the last step.
    """
    wide = F.floor(F.col("bucket") / BUCKETS).cast("int")
    first = written(slim.groupBy(F.col("source").alias("s"), wide.alias("b")).agg(F.sum("size").alias("n")), "mix-buckets")
    per = targets(first.groupBy(F.col("s").alias("source")).agg(F.sum("n").alias("source_size")))
    per = per.withColumn("epochs", F.when(F.col("source_size") > 0, F.least(F.lit(MOST_EPOCHS), F.floor(F.col("target") / F.col("source_size")))).otherwise(0).cast("int"))
    per = written(per.withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size")), "mix-sources")
    ends = written(_ending(first, per.select(F.col("source").alias("s"), F.col("rest").alias("left"))), "mix-ends")
    here = slim.join(_small(ends.select(F.col("s").alias("of"), "ends")), F.col("source").eqNullSafe(F.col("of")) & (wide == F.col("ends")))
    second = here.groupBy(F.col("source").alias("s"), F.col("bucket").alias("b")).agg(F.sum("size").alias("n"))
    ends = written(_ending(second, ends), "mix-ends")
    inside = slim.join(_small(ends.select(F.col("s").alias("of"), "ends", "left")), F.col("source").eqNullSafe(F.col("of")) & (F.col("bucket") == F.col("ends")))
    inside = inside.withColumn("upto", F.sum("size").over(W.partitionBy("source").orderBy("key", "doc_id", "place").rowsBetween(W.unboundedPreceding, 0)))
    near = F.col("upto") - F.col("left") <= F.col("left") - (F.col("upto") - F.col("size"))
    last = inside.where((F.col("upto") <= F.col("left")) | near).groupBy(F.col("source").alias("l")).agg(F.max(F.struct("key", "doc_id", "place")).alias("last"))
    ends = ends.join(last, F.col("s").eqNullSafe(F.col("l")), "left").select(F.col("s").alias("e"), "ends", "last")
    return written(per.join(ends, F.col("source").eqNullSafe(F.col("e")), "left").drop("e", "rest"), "mix-cutoffs")


def _small(table: DataFrame) -> DataFrame:
    """A table with a row for each source, broadcast where it is checked to be small."""
    return F.broadcast(table) if table.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES else table


def chosen(rows: DataFrame, per: DataFrame) -> DataFrame:
    """The keyed rows with times, how often the mix takes each, source_size and target."""
    df = rows.join(_small(per.withColumnRenamed("source", "s")), F.col("source").eqNullSafe(F.col("s")), "left")
    # No bucket to end in: the rest is nothing or the whole source.
    upto = F.struct("key", "doc_id", "place") <= F.col("last")
    more = F.when(F.col("ends").isNull(), False).when(F.col("bucket") != F.col("ends"), F.col("bucket") < F.col("ends")).otherwise(F.coalesce(upto, F.lit(False)))
    return df.withColumn("times", F.least(F.lit(MOST_EPOCHS), F.col("epochs") + more.cast("int")))


_SLIM = ("doc_id", "source", "size", "key", "bucket", "place")


def taken(docs: DataFrame, seed: int = 17) -> DataFrame:
    """doc_id, size, source_size, target, taken of every row."""
    slim = written(keyed(docs, seed).drop("row").withColumn("place", F.monotonically_increasing_id()), "mix-keys")
    out = chosen(slim, cutoffs(slim))
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("times")).alias("taken"))


def mixed(docs: DataFrame, seed: int = 17) -> DataFrame:
    """The mix: every row as often as it is taken. Texts are neither shuffled nor sorted; they are written once, beside their keys and places."""
    rows = written(keyed(docs, seed).withColumn("place", F.monotonically_increasing_id()), "mix-rows")
    out = chosen(rows, cutoffs(rows.select(*_SLIM)))
    # Rows of size 0 cost nothing and stay once, so that a filter before decides about them.
    times = F.when(F.col("size") == 0, F.lit(1)).otherwise(F.col("times"))
    return out.withColumn("times", times).where("times > 0").select("row", F.explode(F.array_repeat(F.lit(0), F.col("times")))).select("row.*")


def oracle(seed: int = 17) -> str:
    """The contract's columns in DuckDB's SQL, for tables without repeated ids."""
    weights = ", ".join(str(float(w)) for w in WEIGHTS)
    return rf"""
WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, source, length(coalesce(text, '')) AS chars, len(regexp_extract_all(coalesce(text, ''), '[^ 	-]+'))::BIGINT AS size,
    (('0x' || substr(md5('{seed}:' || doc_id), 1, 12))::BIGINT + 0.5::DOUBLE) / {2**48}.0::DOUBLE AS u FROM documents),
k AS MATERIALIZED (SELECT doc_id, source, size, -ln(u) / greatest({LEAST_WEIGHT}::DOUBLE, 1 / (1 + abs(chars::DOUBLE / greatest(size, 1) - 6.5::DOUBLE) / 4)) AS key FROM d),
s AS MATERIALIZED (SELECT source, sum(size)::BIGINT AS n, ([{weights}])[((row_number() OVER (ORDER BY source NULLS LAST) - 1) % {len(WEIGHTS)} + 1)::INT]::DOUBLE AS w FROM k GROUP BY source),
o AS MATERIALIZED (SELECT *, {float(MOST_EPOCHS)}::DOUBLE * n AS cap, row_number() OVER (ORDER BY {float(MOST_EPOCHS)}::DOUBLE * n / w, source NULLS LAST) AS r FROM s),
f AS (SELECT 0 AS r, {SHARE}::DOUBLE * (SELECT sum(n) FROM s)::DOUBLE AS left_over, (SELECT sum(w) FROM s) AS left_w, true AS goes_on
    UNION ALL SELECT o.r, f.left_over - o.cap, f.left_w - o.w, true FROM f JOIN o ON o.r = f.r + 1 WHERE f.left_over / f.left_w >= o.cap / o.w),
z AS (SELECT * FROM f ORDER BY r DESC LIMIT 1),
t AS MATERIALIZED (SELECT source, n, CASE WHEN r <= (SELECT r FROM z) THEN cap ELSE w * ((SELECT left_over FROM z) / (SELECT left_w FROM z)) END AS target FROM o),
q AS (SELECT k.*, t.n, t.target, CASE WHEN t.n > 0 THEN least({MOST_EPOCHS}, floor(t.target / t.n))::INT ELSE 0 END AS epochs, sum(size) OVER (PARTITION BY k.source ORDER BY key, doc_id ROWS UNBOUNDED PRECEDING) AS upto
    FROM k JOIN t ON k.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, n AS source_size, target, (size * least({MOST_EPOCHS}, epochs + CASE WHEN n > 0 AND target - epochs * n > 0 AND (upto <= target - epochs * n OR upto - (target - epochs * n) <= (target - epochs * n) - (upto - size)) THEN 1 ELSE 0 END))::BIGINT AS taken FROM q"""
