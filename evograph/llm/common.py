"""What several operators share: the word rule, running totals within an array, and tables kept in the shared folder."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space that separates words.
SEPARATORS = r"[\x20\x09-\x0D]+"


def words(text: Column) -> Column:
    """The words of a text as an array; none for a null text."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SEPARATORS), "")


def n_words(text: Column) -> Column:
    """The number of words, without an array of them beyond the split."""
    parts = F.split(F.coalesce(text, F.lit("")), SEPARATORS)
    return F.size(F.array_remove(parts, "")).cast("long")


def read_table(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """One of the given tables. Python workers of a local session find this package even if the driver started elsewhere."""
    here, known = str(Path(__file__).parents[2]), spark.sparkContext.environment.get("PYTHONPATH", "")
    if here not in known.split(os.pathsep):
        spark.sparkContext.environment["PYTHONPATH"] = os.pathsep.join(x for x in (known, here) if x)
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the driver and all executors see: spark.checkpoint.dir of the session.

    Only where that is unset, as in local tests, a temporary folder serves and is set for the session.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='evograph-')}"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def new_folder(spark: SparkSession, name: str) -> str:
    """A path below the shared folder that nothing uses yet."""
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


#: What goes to a Python worker at a time, on either side of its socket.
ARROW = {"spark.sql.execution.arrow.maxRecordsPerBatch": "512", "spark.sql.execution.arrow.maxBytesPerBatch": "4194304"}


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """Plans made inside send rows to Python in small Arrow batches: whole texts of 10,000 rows at a time would fill an executor."""
    before = {k: spark.conf.get(k, None) for k in ARROW}
    for k, v in ARROW.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def written(df: DataFrame, name: str) -> DataFrame:
    """The rows as a Parquet table in the shared folder: lineage ends there, and lost executors cost nothing of it."""
    path = new_folder(df.sparkSession, name)
    with small_batches(df.sparkSession):
        df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._evograph_folder = path
    _MADE.append(path)
    return out


#: The folders that `written` made in this process and nobody has deleted.
_MADE: list[str] = []


def _delete(spark: SparkSession, folders: list[str]) -> None:
    conf = spark._jsparkSession.sessionState().newHadoopConf()
    for folder in folders:
        path = spark._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(conf).delete(path, True)
        if folder in _MADE:
            _MADE.remove(folder)


def forget(*tables: DataFrame) -> None:
    """Delete what `written` made, once nothing reads it any more."""
    for t in tables:
        _delete(t.sparkSession, [t._evograph_folder])


@contextmanager
def passing(spark: SparkSession) -> Iterator[None]:
    """Whatever `written` makes inside is deleted at the end: for a step whose result has been written elsewhere by then."""
    before = set(_MADE)
    yield
    _delete(spark, [f for f in _MADE if f not in before])


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """An expression over a value that is made once. Written out, or as a column that the optimizer folds in, it would be made anew for each element
    of a lambda around it."""
    return F.get(F.transform(F.array(value), body), 0)


#: Length of the stretches of an array that are totalled one after another.
STRETCH = 64


def running(values: Column, total: Callable[[Column], Column] | None = None, both: Callable[[Column, Column], Column] | None = None) -> Column:
    """The running totals of an array of whole numbers: sums, or what `total` makes of an array and `both` of two totals.

    Arrays in Spark can't be appended to in place, so totals are taken by stretches: those of whole stretches first, then those within each.
    The work is n * STRETCH for n values, not n squared.
    """
    total = total or (lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda x, y: x + y))
    both = both or (lambda x, y: x + y)
    zero = F.array(F.lit(0).cast("long"))

    def totals(v: Column) -> Column:
        stretches = F.transform(F.sequence(F.lit(0), F.floor((F.size(v) - 1) / STRETCH).cast("int")), lambda k: total(F.slice(v, k * STRETCH + 1, STRETCH)))
        before = F.aggregate(stretches, zero, lambda acc, x: F.concat(acc, F.array(both(F.element_at(acc, -1), x))))

        def upto(b: Column) -> Column:
            def one(x: Column, i: Column) -> Column:
                k = F.floor(i / STRETCH).cast("int")
                return both(F.get(b, k), total(F.slice(v, k * STRETCH + 1, i % STRETCH + 1)))

            return F.transform(v, one)

        return F.when(F.size(v) > 0, let(before, upto)).otherwise(F.array().cast("array<bigint>"))

    return let(values, totals)


#: A text of which many parts are asked is cut into pieces of this many characters first: Spark counts characters from a text's start.
PIECE = 512


def pieces(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{PIECE}}}"), F.lit(0))


def part(cut: Column, start: Column, end: Column) -> Column:
    """The characters from start (counted from 0) to before end of a text cut by `pieces`."""
    first, last = (F.floor(x / PIECE).cast("int") for x in (start, F.greatest(end - 1, start)))
    inner = F.array_join(F.slice(cut, first + 1, last - first + 1), "")
    return F.when(end > start, F.substr(inner, (start % PIECE + 1).cast("int"), (end - start).cast("int"))).otherwise("")


def span_sql(kinds: dict[str, str], holds: dict[str, str]) -> str:
    """doc_id, n_<kind>, base_sha256 in DuckDB's SQL: matches of the kinds' expressions, in the order of the kinds, that hold. holds: conditions on the match x.

    Positions come from the lengths of matches and of the pieces between them. For small tables.
    """
    quoted = {k: rx.replace("'", "''") for k, rx in kinds.items()}
    size = lambda of: f"coalesce(list_sum(list_transform({of}, lambda q: length(q))), 0)"
    one = " UNION ALL ".join(
        f"SELECT doc_id, {r} AS rank, '{k}' AS kind, unnest(m) AS x, unnest(list_transform(range(1, len(m) + 1), lambda i: {size('p[1:i]')} + {size('m[1:i - 1]')})) AS s FROM (SELECT doc_id, regexp_extract_all(t, '{rx}') AS m, regexp_split_to_array(t, '{rx}') AS p FROM d)"
        for r, (k, rx) in enumerate(quoted.items()))
    return f"""
WITH d AS MATERIALIZED (SELECT doc_id, coalesce(text, '') AS t FROM documents),
f AS MATERIALIZED ({one}),
h AS MATERIALIZED (SELECT doc_id, rank, kind, s::BIGINT AS s, s::BIGINT + length(x) AS e FROM f WHERE CASE kind {' '.join(f"WHEN '{k}' THEN {v}" for k, v in holds.items())} END),
g AS (SELECT doc_id, {', '.join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in kinds)}, string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, rank) AS joined FROM h GROUP BY doc_id)
SELECT d.doc_id, {', '.join(f"coalesce(n_{k}, 0)::BIGINT AS n_{k}" for k in kinds)}, sha256(coalesce(joined, '')) AS base_sha256 FROM d LEFT JOIN g ON g.doc_id = d.doc_id"""
