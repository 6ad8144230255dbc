"""Quality rules: a table of thresholds, compiled into one projection of built-in functions.

A rule bounds one ratio of a document. `compile_rules` turns the table into a single boolean column; the
measures behind it are array and string functions, so that no row leaves the JVM and nothing is shuffled.

Defined results: a null or blank text has no words, all its counts are 0 and it fails. Repeated rows and
repeated ids are judged row by row; further columns of the input pass through `measured` untouched, whatever their names, unless
they bear the name of a measure, in which case the measure takes the name. An empty table gives an empty table.
Repeated windows are compared by 64-bit hashes within one text.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evograph.llm.common import words

WINDOW = 5

# Frequent function words of four languages, of any length; the topics' list has words of three letters or more.
STOP_WORDS = tuple(
    "the of and to in a is that for it on was with be as by are this at from or an not "
    "de la el que en y los las del se un una por con para su al es "
    "le les des et du une est dans pour qui au sur pas par ne ce "
    "der die und den von zu das mit sich dem ist ein eine auf für nicht im".split()
)


@dataclass(frozen=True)
class Rule:
    """`low <= measure <= high` for a document to be kept."""

    measure: str
    low: float | None = None
    high: float | None = None


#: Of a hundred words two are expected to be stop words.
STOP_SHARE = 0.02

#: Production thresholds. Ratios are by word unless the name says line. `stop_words_short` is a number, not a ratio: by how many stop words a text
#: falls short of STOP_SHARE of its words. Falling short by one is granted to every text, as a few sentences may lack them by chance; so a text of 50
#: words may do without, one of 500 needs nine. A word stutters if it equals the one before it.
RULES = (
    Rule("n_words", low=10),
    Rule("repeat_ratio", high=0.2),
    Rule("mean_word_length", low=2.0, high=14.0),
    Rule("symbol_ratio", high=0.1),
    Rule("stop_words_short", high=1.0),
    Rule("bang_ratio", high=0.3),
    Rule("stutter_ratio", high=0.3),
    Rule("dup_line_ratio", high=0.5),
    Rule("ellipsis_line_ratio", high=0.3),
)


def compile_rules(rules: tuple[Rule, ...]) -> Column:
    """One boolean column for the whole table; an unknown measure is an error of the analyzer."""
    verdict = F.lit(True)
    for r in rules:
        if r.low is not None:
            verdict = verdict & (F.col(r.measure) >= F.lit(r.low))
        if r.high is not None:
            verdict = verdict & (F.col(r.measure) <= F.lit(r.high))
    return verdict


def _covered(starts: Column) -> Column:
    """How many words ascending window starts cover."""
    step = lambda acc, s: F.struct((acc["n"] + WINDOW - F.greatest(F.lit(0), acc["end"] - s)).alias("n"), (s + WINDOW).alias("end"))
    return F.aggregate(starts, F.struct(F.lit(0).alias("n"), F.lit(0).alias("end")), step, lambda acc: acc["n"])


RATIOS = ("repeat_ratio", "mean_word_length", "symbol_ratio", "stop_words_short", "bang_ratio", "stutter_ratio", "dup_line_ratio", "ellipsis_line_ratio")
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def measured(docs: DataFrame, text: str = "text") -> DataFrame:
    """The documents with all counts and ratios. Inside, an input row is one struct, so that its columns clash with nothing."""
    t = F.coalesce(F.col("t"), F.lit(""))
    removed = lambda of: F.length(t) - F.length(F.regexp_replace(t, of, ""))
    df = docs.select(F.struct(*docs.columns).alias("row"), F.col(text).alias("t")).withColumns({
        "w": words(F.col("t")),
        "lines": F.filter(F.split(t, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")),
        "n_symbols": removed(r"[#*$%&|<>]+").cast("long"),
        "bangs": removed("!+"),
    }).drop("t")
    df = df.withColumns({
        "n_words": F.size("w").cast("long"),
        "word_chars": F.length(F.array_join("w", "")).cast("long"),
        "n_dup_lines": (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long"),
        "n_lines": F.size("lines"),
        "ellipses": F.size(F.filter("lines", lambda x: x.endswith("...") | x.endswith("…"))),
        "stops": F.size(F.filter("w", lambda w: w.isin(*STOP_WORDS))),
        "h": F.transform("w", lambda w: F.xxhash64(w)),
    }).drop("w", "lines")
    df = df.withColumn("win", F.when(F.col("n_words") >= WINDOW, F.transform(
        F.sequence(F.lit(0), F.size("h") - WINDOW), lambda i: F.xxhash64(*(F.get(F.col("h"), i + k) for k in range(WINDOW))))))
    df = df.withColumn("stutters", F.when(F.col("n_words") >= 2, F.size(F.filter(F.sequence(F.lit(1), F.size("h") - 1), lambda i: F.get(F.col("h"), i) == F.get(F.col("h"), i - 1)))).otherwise(0))
    # Only a text with some window twice is sorted.
    df = df.withColumn("at", F.when(F.size(F.array_distinct("win")) < F.size("win"), F.sort_array(F.transform("win", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    same = lambda p, k: F.coalesce(F.get(F.col("at"), k)["h"] == p["h"], F.lit(False))
    twice = F.filter("at", lambda p, k: same(p, k - 1) | same(p, k + 1))
    df = df.withColumn("starts", F.sort_array(F.transform(twice, lambda p: p["i"])))
    df = df.withColumn("n_repeat_words", F.coalesce(_covered(F.col("starts")), F.lit(0)).cast("long"))
    n, lines = F.greatest(F.col("n_words"), F.lit(1)), F.greatest(F.col("n_lines"), F.lit(1))
    ratios = (
        F.col("n_repeat_words") / n, F.col("word_chars") / n, F.col("n_symbols") / n, F.col("n_words") * STOP_SHARE - F.col("stops"),
        F.col("bangs") / n, F.col("stutters") / n, F.col("n_dup_lines") / lines, F.col("ellipses") / lines,
    )
    own = [F.col("row")[c].alias(c) for c in docs.columns if c not in COUNTS and c not in RATIOS]
    return df.select(*own, *COUNTS, *(v.alias(k) for k, v in zip(RATIOS, ratios, strict=True)))


def judged(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text: str = "text") -> DataFrame:
    """Measures, base verdict and the verdict of the rules."""
    base = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    return measured(docs, text).withColumn("base_failed", base).withColumn("kept", ~F.col("base_failed") & compile_rules(rules))


def kept_documents(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows that pass, with the input's own columns."""
    marked = docs.select(F.struct(*docs.columns).alias("row"), F.col("text"))
    # The id keeps the filter above the measures: pushed below them, it would repeat each of them where it is used.
    verdict = F.col("kept") & (F.monotonically_increasing_id() >= 0)
    return judged(marked, rules).select("row", verdict.alias("stays")).where("stays").select("row.*")


def oracle() -> str:
    """The contract's columns in DuckDB's SQL."""
    stops = ", ".join(f"'{w}'" for w in STOP_WORDS)
    bounds = []
    for r in RULES:
        bounds += [f"{r.measure} >= {r.low}"] * (r.low is not None) + [f"{r.measure} <= {r.high}"] * (r.high is not None)
    return rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM documents),
win AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, array_to_string(w[i:i+{WINDOW - 1}], ' ')) AS c
    FROM d, unnest(range(1, len(w) - {WINDOW - 2})) AS r(i)),
rep AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM win, unnest(range(0, {WINDOW})) AS o(k) WHERE c > 1 GROUP BY doc_id),
m AS (SELECT d.doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars,
    length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols,
    length(t) - length(replace(t, '!', '')) AS bangs, len(lines) AS n_lines,
    len(lines) - len(list_distinct(lines)) AS n_dup_lines,
    len(list_filter(lines, lambda x: ends_with(x, '...') OR ends_with(x, '…'))) AS ellipses,
    len(list_filter(w, lambda x: x IN ({stops}))) AS stops, len(list_filter(range(2, len(w) + 1), lambda i: w[i] = w[i - 1])) AS stutters, coalesce(n_repeat_words, 0) AS n_repeat_words
    FROM d LEFT JOIN rep ON d.doc_id = rep.doc_id),
q AS (SELECT *, n_repeat_words / greatest(n_words, 1) AS repeat_ratio, word_chars / greatest(n_words, 1) AS mean_word_length,
    n_symbols / greatest(n_words, 1) AS symbol_ratio, n_words * {STOP_SHARE}::DOUBLE - stops AS stop_words_short, stutters / greatest(n_words, 1) AS stutter_ratio, bangs / greatest(n_words, 1) AS bang_ratio,
    n_dup_lines / greatest(n_lines, 1) AS dup_line_ratio, ellipses / greatest(n_lines, 1) AS ellipsis_line_ratio,
    (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed FROM m)
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
    n_repeat_words::BIGINT AS n_repeat_words, base_failed, NOT base_failed AND {' AND '.join(bounds)} AS kept FROM q"""
