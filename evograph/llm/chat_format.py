"""Chat formatting with a grammar round trip, in array and string functions alone.

A conversation renders as one turn after another, `<s>` level role `[INST]` text `[/INST]</s>`. A parser that
knows only the grammar reads the string back. A turn is first written as it stands (level 0); where the parser
does not return that very turn, because role or text hold a control string, it is written escaped (level 1).
The joined string is parsed once more, and a conversation that still differs is escaped throughout, so that
what is returned always reads back to its source.

Defined results: rows of a conversation go by turn, then role, then text, null turns first; repeated rows are turns
of their own; null texts and roles are empty; null conv_id is a conversation too. Further columns are ignored.
An empty table gives an empty table. Memory: one conversation is one string, so a task holds one conversation at a time.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evograph.llm.common import let, part, pieces, running

# The template's control strings and its escapes.
CONTROLS = r"</?s>|\[/?INST\]"
ESCAPES = (("\\", "\\s"), ("<", "\\l"), ("[", "\\b"))


def escape(x: Column) -> Column:
    """No control string is left; every backslash is followed by a letter that tells what it stands for."""
    for plain, coded in ESCAPES:
        x = F.replace(x, F.lit(plain), F.lit(coded))
    return x


def unescape(x: Column) -> Column:
    for plain, coded in reversed(ESCAPES):
        x = F.replace(x, F.lit(coded), F.lit(plain))
    return x


def render_turn(turn: Column, level: int) -> Column:
    of = escape if level else (lambda x: x)
    return F.concat(F.lit(f"<s>{level}"), of(turn["role"]), F.lit("[INST]"), of(turn["text"]), F.lit("[/INST]</s>"))


def parse(formatted: Column) -> Column:
    """The turns in a formatted string: level, role, text, and the number of characters that the text takes in it.

    What the grammar does not allow becomes a turn of nulls.
    """
    grammar = r"(?s)\A<s>([01])(.*?)\[INST\](.*)\[/INST\]\z"
    pieces = F.split(formatted, "</s>", -1)

    def turn(piece: Column) -> Column:
        level, role, text = (F.regexp_extract(piece, grammar, k) for k in (1, 2, 3))
        fits = piece.rlike(grammar) & ~role.rlike(CONTROLS) & ~text.rlike(CONTROLS)
        read = lambda x: F.when(fits, F.when(level == "1", unescape(x)).otherwise(x))
        return F.struct(F.when(fits, level).alias("level"), read(role).alias("role"), read(text).alias("text"), F.length(text).alias("chars"), F.length(piece).alias("all"))

    return F.transform(F.slice(pieces, F.lit(1), F.size(pieces) - 1), turn)


def _same(parsed: Column, turns: Column) -> Column:
    return F.transform(parsed, lambda p: F.struct(p["role"].alias("role"), p["text"].alias("text"))).eqNullSafe(turns)


def conversations(rows: DataFrame) -> DataFrame:
    """One row per conversation: conv_id, turns."""
    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    listed = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(turn)).alias("_rows"))
    return listed.select("conv_id", F.transform("_rows", lambda r: F.struct(r["role"].alias("role"), r["text"].alias("text"))).alias("turns"))


def formatted(rows: DataFrame) -> DataFrame:
    """conv_id, turns, formatted, parsed (from formatted), loss_mask: lengths of stretches, whether they bear loss, and the level of their escapes."""

    def settled(t: Column) -> Column:
        raw = render_turn(t, 0)
        return F.when(_same(parse(raw), F.array(t)), raw).otherwise(render_turn(t, 1))

    df = conversations(rows).withColumn("_first", F.array_join(F.transform("turns", settled), ""))
    df = df.withColumn("_parsed", parse(F.col("_first")))
    df = df.withColumn("_ok", _same(F.col("_parsed"), F.col("turns")))
    df = df.withColumn("formatted", F.when(F.col("_ok"), F.col("_first")).otherwise(F.array_join(F.transform("turns", lambda t: render_turn(t, 1)), "")))
    df = df.withColumn("parsed", F.when(F.col("_ok"), F.col("_parsed")).otherwise(parse(F.col("formatted"))))
    tail = len("[/INST]</s>")
    stretch = lambda n, loss, level: F.struct(n.alias("chars"), loss.alias("loss"), level.alias("level"))
    none = F.lit(None).cast("string")
    mask = F.flatten(F.transform("parsed", lambda p: F.array(
        stretch(p["all"] + 4 - p["chars"] - tail, F.lit(False), none), stretch(p["chars"], p["role"] == "assistant", p["level"]), stretch(F.lit(tail), F.lit(False), none))))
    return df.select("conv_id", "turns", "formatted", "parsed", mask.alias("loss_mask"))


def under_mask(rows: DataFrame) -> DataFrame:
    """The formatted conversations with `loss_text`: what stands in `formatted` under the stretches of the mask that bear loss, unescaped as marked.

    The parsed turns have no part in it. Stretches are cut from pieces of the string, so the work grows with its length.
    """

    def texts(b: Column) -> Column:
        def one(m: Column, i: Column) -> Column:
            end = F.get(b["upto"], i)
            said = part(b["cut"], end - m["chars"], end)
            return F.when(m["loss"], F.when(m["level"] == "1", unescape(said)).otherwise(said)).otherwise("")

        return F.array_join(F.transform("loss_mask", one), "")

    upto = running(F.transform("loss_mask", lambda m: m["chars"].cast("long")))
    return formatted(rows).withColumn("loss_text", let(F.struct(upto.alias("upto"), pieces(F.col("formatted")).alias("cut")), texts))


def digests(rows: DataFrame) -> DataFrame:
    """What the contract asks for, all of it read back from the formatted string: turns by the parser, loss by the mask."""
    said = F.array_join(F.transform("parsed", lambda p: F.concat(p["role"], F.lit("\n"), p["text"], F.lit("\n"))), "")
    df = under_mask(rows).select("conv_id", "formatted", "loss_text", F.size("parsed").cast("long").alias("n_turns"), F.sha2(said, 256).alias("turns_sha256"))
    return df.select("conv_id", "n_turns", "turns_sha256", F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2("loss_text", 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"))


def oracle() -> str:
    return r"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
    UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
t AS (SELECT *, regexp_matches(role, '</?s>|\[/?INST\]') OR regexp_matches(text, '</?s>|\[/?INST\]') AS hard FROM c),
g AS (SELECT conv_id, count(*) AS n_turns,
    string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text) AS said,
    coalesce(string_agg(text, '' ORDER BY turn, text) FILTER (role = 'assistant'), '') AS loss,
    sum(21 + length(role) + length(text) + CASE WHEN hard THEN length(regexp_replace(role || text, '[^\\<\[]', '', 'g')) ELSE 0 END) AS formatted_chars
    FROM t GROUP BY conv_id)
SELECT conv_id::BIGINT AS conv_id, n_turns::BIGINT AS n_turns, sha256(said) AS turns_sha256, length(loss)::BIGINT AS loss_chars,
    sha256(loss) AS loss_sha256, formatted_chars::BIGINT AS formatted_chars FROM g"""
