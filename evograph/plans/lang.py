"""The filter language over pivots: an expression tree, its textual form, its compilation, and how it moves with the threshold.

`Contains("data").Emerge("graph").Past.Live(">=", 3)` as text is a chain of filters, all of which must hold. `Future` and `Past` set the
side that what follows refers to (future at first), within `Minus(F)` and `Union(F)`, too. `Minus(F)` holds where F does not, `Union(F)` where what stands
before it or F does, `Path(F)` where some topic of the pivot's current side satisfies F at the same threshold; inside, the side is future again.

An empty side has liveliness 0 and no other measures; an atom on a missing measure is false, and so Minus of it is true.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evograph.sources.shared import forget, kept

MEASURES = {"Live": "live", "Revol": "revol", "Pevol": "pevol_edge", "Split": "split", "Conv": "conv"}
CLASSES = {"Emerge": "emerging", "Decay": "decaying", "Stable": "stable", "Specific": "specific"}
OPERATORS = {"=": "=", "==": "=", "<=": "<=", ">=": ">=", "<": "<", ">": ">"}


class Expr:
    def __and__(self, other: Expr) -> Expr:
        return And(self, other)

    def __or__(self, other: Expr) -> Expr:
        return Or(self, other)

    def __invert__(self) -> Expr:
        return Not(self)


@dataclass(frozen=True)
class Period(Expr):
    op: str
    value: int


@dataclass(frozen=True)
class Contains(Expr):
    """Some of the terms (mode any) or all of them (all) are labels of the pivot, its past or its future (scope)."""

    terms: tuple[str, ...]
    mode: str = "any"
    scope: str = "own"


@dataclass(frozen=True)
class Class(Expr):
    kind: str
    terms: tuple[str, ...]


@dataclass(frozen=True)
class Measure(Expr):
    column: str
    op: str
    value: float
    side: str = "future"


@dataclass(frozen=True)
class And(Expr):
    left: Expr
    right: Expr


@dataclass(frozen=True)
class Or(Expr):
    left: Expr
    right: Expr


@dataclass(frozen=True)
class Not(Expr):
    inner: Expr


@dataclass(frozen=True)
class Path(Expr):
    inner: Expr
    side: str = "future"


@dataclass(frozen=True)
class PathTo(Expr):
    topic: int
    side: str = "future"


# --- text -----------------------------------------------------------------------------------------------------------

_TOKEN = re.compile(r"""\s*(?:(?P<name>[A-Za-z]+)|(?P<number>-?\d+(?:\.\d+)?)|"(?P<text>[^"]*)"|'(?P<quote>[^']*)'|(?P<op><=|>=|==|=|<|>)|(?P<mark>[().,]))""")


def parse(text: str) -> Expr:
    """The tree of a chain such as `Contains("a").Minus(Emerge("b")).Past.Live(>= 3)`."""
    tokens, at = [], 0
    text = text.strip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"can't read the query at {text[at : at + 20]!r}")
        kind = m.lastgroup
        tokens.append(("text" if kind == "quote" else kind, m[kind]))
        at = m.end()
    expr, rest = _chain(tokens, "future")
    if rest:
        raise ValueError(f"{rest[0][1]!r} is left over")
    return expr


def _chain(tokens: list, side: str) -> tuple[Expr, list]:
    found = None
    while tokens and tokens[0][0] == "name":
        name, tokens = tokens[0][1], tokens[1:]
        if name in ("Future", "Past"):
            side = name.lower()
        else:
            if tokens[:1] != [("mark", "(")]:
                raise ValueError(f"{name} needs arguments")
            tokens = tokens[1:]
            if name in ("Minus", "Union", "Path"):
                inner, tokens = _chain(tokens, "future" if name == "Path" else side)
                if name == "Union" and found is None:
                    raise ValueError("Union needs something before it")
                found = Or(found, inner) if name == "Union" else _both(found, Not(inner) if name == "Minus" else Path(inner, side))
            else:
                args = []
                while tokens and tokens[0] != ("mark", ")"):
                    if tokens[0] != ("mark", ","):
                        args.append(tokens[0])
                    tokens = tokens[1:]
                found = _both(found, _atom(name, args, side))
            if tokens[:1] != [("mark", ")")]:
                raise ValueError(f"{name} is not closed")
            tokens = tokens[1:]
        if tokens[:1] == [("mark", ".")]:
            tokens = tokens[1:]
            if not tokens or tokens[0][0] != "name":
                raise ValueError("a filter has to follow the dot")
        else:
            break
    if found is None:
        raise ValueError("the query has no filter")
    return found, tokens


def _both(a: Expr | None, b: Expr) -> Expr:
    return b if a is None else And(a, b)


def _atom(name: str, args: list, side: str) -> Expr:
    if name == "Contains" or name in CLASSES:
        if not args or any(k != "text" for k, _ in args):
            raise ValueError(f"{name} takes terms in quotes")
        terms = tuple(v for _, v in args)
        return Contains(terms) if name == "Contains" else Class(CLASSES[name], terms)
    if name == "Period" or name in MEASURES:
        if [k for k, _ in args] != ["op", "number"]:
            raise ValueError(f"{name} takes a comparison and a number")
        op, value = OPERATORS[args[0][1]], float(args[1][1])
        return Period(op, int(value)) if name == "Period" else Measure(MEASURES[name], op, value, side)
    if name == "PathTo" and [k for k, _ in args] == ["number"]:
        return PathTo(int(args[0][1]), side)
    raise ValueError(f"there is no filter {name}")


def by_example(form: dict) -> Expr:
    """The conjunction of what a form states: period, contains, emerge, ..., and measures as (op, value) by side."""
    parts: list[Expr] = []
    if "period" in form:
        parts.append(Period(*form["period"]))
    if form.get("contains"):
        parts.append(Contains(tuple(form["contains"])))
    parts += [Class(kind, tuple(form[name.lower()])) for name, kind in CLASSES.items() if form.get(name.lower())]
    for side in ("future", "past"):
        parts += [Measure(MEASURES[k.capitalize()], op, float(v), side) for k, (op, v) in form.get(side, {}).items()]
    if not parts:
        raise ValueError("the form is empty")
    return reduce(And, parts)


# --- how truth moves with the threshold --------------------------------------------------------------------------------

STATIC, MONO, ANTI, NONE = KINDS = ("static", "mono", "anti", "none")


def combine(a: str, b: str) -> str:
    """The kind of a conjunction or disjunction: static is neutral, equal kinds stay, all else is none."""
    if STATIC in (a, b):
        return b if a == STATIC else a
    return a if a == b else NONE


# The published kinds of a conjunction, a disjunction and (of the first) a negation. It differs from the sound ones.
PUBLISHED = {
    (MONO, MONO): (MONO, MONO, ANTI), (MONO, ANTI): (NONE, STATIC, ANTI), (MONO, NONE): (NONE, MONO, ANTI), (MONO, STATIC): (MONO, STATIC, ANTI),
    (ANTI, ANTI): (ANTI, ANTI, MONO), (ANTI, NONE): (NONE, ANTI, MONO), (ANTI, STATIC): (ANTI, ANTI, MONO),
    (NONE, NONE): (NONE, NONE, NONE), (NONE, STATIC): (NONE, STATIC, NONE),
}


def published(a: str, b: str) -> tuple[str, str]:
    """The published kinds of a and b joined by AND and by OR, for comparison only."""
    return (PUBLISHED.get((a, b)) or PUBLISHED.get((b, a)) or (STATIC, STATIC, STATIC))[:2]


def kind(e: Expr) -> str:
    """mono: once true, true at every higher threshold; anti: at every lower one; static: the same at all."""
    if isinstance(e, Period) or isinstance(e, Contains) and e.scope == "own":
        return STATIC
    if isinstance(e, (PathTo, Contains)):
        return ANTI
    if isinstance(e, Class):
        return {"stable": ANTI, "specific": MONO}.get(e.kind, NONE)
    if isinstance(e, Measure):
        return {">=": ANTI, ">": ANTI, "<=": MONO, "<": MONO}.get(e.op, NONE) if e.column == "live" else NONE
    if isinstance(e, Not):
        return {MONO: ANTI, ANTI: MONO}.get(kind(e.inner), kind(e.inner))
    if isinstance(e, Path):
        return combine(ANTI, kind(e.inner))
    return combine(kind(e.left), kind(e.right))


# --- compilation ---------------------------------------------------------------------------------------------------------


def conjuncts(e: Expr) -> list[Expr]:
    """The parts that all have to hold, cheapest first: fixed properties, then labels and measures, then paths."""
    flat = [*conjuncts(e.left), *conjuncts(e.right)] if isinstance(e, And) else [e]
    return sorted(flat, key=lambda x: (has_path(x), kind(x) != STATIC)) if isinstance(e, And) else flat


def has_path(e: Expr) -> bool:
    if isinstance(e, (Path, PathTo)):
        return True
    return any(has_path(x) for x in vars(e).values() if isinstance(x, Expr))


def _compare(c: Column, op: str, value: float) -> Column:
    return {"=": c == value, "<=": c <= value, ">=": c >= value, "<": c < value, ">": c > value}[op]


def column(e: Expr) -> Column:
    """An expression without paths as a column over the pivot table. Never null."""
    if isinstance(e, Period):
        return _compare(F.col("period"), e.op, e.value)
    if isinstance(e, (Contains, Class)):
        name = {"own": "labels", "past": "labels_past", "future": "labels_future"}[e.scope] if isinstance(e, Contains) else e.kind
        terms = F.array(*(F.lit(t) for t in e.terms))
        holds = F.size(F.array_except(terms, F.col(name))) == 0 if isinstance(e, Contains) and e.mode == "all" else F.arrays_overlap(F.col(name), terms)
        return F.coalesce(holds, F.lit(False))
    if isinstance(e, Measure):
        return F.coalesce(_compare(F.col(f"{e.column}_{e.side}"), e.op, e.value), F.lit(False))
    if isinstance(e, Not):
        return ~column(e.inner)
    if isinstance(e, And):
        return column(e.left) & column(e.right)
    if isinstance(e, Or):
        return column(e.left) | column(e.right)
    raise TypeError(f"{type(e).__name__} is no column")


def sql(e: Expr) -> str:
    """The same as SQL text over the view `pivots`."""
    text = lambda t: "'" + t.replace("'", "''") + "'"
    if isinstance(e, Period):
        return f"period {e.op} {e.value}"
    if isinstance(e, (Contains, Class)):
        name = {"own": "labels", "past": "labels_past", "future": "labels_future"}[e.scope] if isinstance(e, Contains) else e.kind
        if isinstance(e, Contains) and e.mode == "all":
            return "(" + " AND ".join(f"array_contains({name}, {text(t)})" for t in e.terms) + ")"
        return f"arrays_overlap({name}, array({', '.join(map(text, e.terms))}))"
    if isinstance(e, Measure):
        return f"coalesce({e.column}_{e.side} {e.op} {e.value}, false)"
    if isinstance(e, Not):
        return f"NOT ({sql(e.inner)})"
    if isinstance(e, And):
        return f"({sql(e.left)}) AND ({sql(e.right)})"
    if isinstance(e, Or):
        return f"({sql(e.left)}) OR ({sql(e.right)})"
    raise TypeError(f"{type(e).__name__} has no SQL without a join")


@dataclass
class Query:
    """Pivots (pivot, beta_idx) that satisfy an expression.

    pivots: the table of label classes and measures of both sides. closed: t1, t2, w, for paths; betas: the thresholds by index.
    """

    pivots: DataFrame
    closed: DataFrame
    betas: list[float]

    def run(self, e: Expr | str) -> DataFrame:
        return self._rows(parse(e) if isinstance(e, str) else e, self.pivots).select("pivot", "beta_idx")

    def _rows(self, e: Expr, rows: DataFrame) -> DataFrame:
        for part in conjuncts(e):
            rows = self._one(part, rows)
        return rows

    def _one(self, e: Expr, rows: DataFrame) -> DataFrame:
        key = ["pivot", "beta_idx"]
        if not has_path(e):
            return rows.where(column(e))
        if isinstance(e, And):
            return self._rows(e, rows)
        if isinstance(e, Path):
            return rows.join(self._reaching(self._rows(e.inner, self.pivots).select("pivot", "beta_idx"), e.side), key, "left_semi")
        if isinstance(e, PathTo):
            goal = self.pivots.where(F.col("pivot") == e.topic).select("pivot", "beta_idx")
            return rows.join(self._reaching(goal, e.side), key, "left_semi")
        if isinstance(e, Not):
            return rows.join(self._rows(e.inner, rows).select(*key), key, "left_anti")
        left, right = (self._rows(x, rows).select(*key) for x in (e.left, e.right))
        return rows.join(left.unionByName(right), key, "left_semi")

    def _reaching(self, goal: DataFrame, side: str) -> DataFrame:
        """The pivots with some goal on that side, at the goal's threshold: one look-up of the pair's highest threshold."""
        own, other = ("t1", "t2") if side == "future" else ("t2", "t1")
        beta = F.element_at(F.array(*(F.lit(float(b)) for b in self.betas)), F.col("beta_idx") + 1)
        goal = goal.select(F.col("pivot").alias("_g"), "beta_idx")
        return self.closed.join(goal, self.closed[other] == goal["_g"]).where(F.col("w") >= beta).select(F.col(own).alias("pivot"), "beta_idx").distinct()

    def boundary(self, e: Expr, probed: list[int] | None = None) -> DataFrame:
        """pivot, bound: for an anti-monotonic expression the highest threshold at which it holds, for a monotonic one the lowest.

        Each pivot's thresholds are searched by halves, all pivots at once: a round evaluates the expression on one row of each pivot that is still
        open, so b thresholds cost log2(b + 1) rows of a pivot and not b. probed: gets the number of rows of each round.
        """
        k = kind(e)
        if k not in (MONO, ANTI):
            raise ValueError(f"the expression is {k}")
        # anti: what is true lies from the lowest threshold up to the bound, which is in (low, high]; mono: from the bound on, which is in [low, high).
        ends = self.pivots.groupBy("pivot").agg(F.min("beta_idx").alias("first"), F.max("beta_idx").alias("last"))
        low, high = ("first", "last") if k == MONO else (F.col("first") - 1, F.col("last"))
        state = kept(ends.select("pivot", "first", "last", F.col(low).alias("low") if k == MONO else low.alias("low"), (F.col("last") + 1 if k == MONO else high).alias("high")), "boundary")
        mid = F.floor((F.col("low") + F.col("high") + (1 if k == ANTI else 0)) / 2).cast("int")
        for _ in range(len(self.betas).bit_length()):
            asked = state.where("low < high").select("pivot", mid.alias("beta_idx"))
            true = self._rows(e, self.pivots.join(asked, ["pivot", "beta_idx"], "left_semi")).select("pivot", F.lit(True).alias("true"))
            if probed is not None:
                probed.append(asked.count())
            both = state.join(true, "pivot", "left").withColumns({"mid": mid, "true": F.coalesce("true", F.lit(False)), "open": F.col("low") < F.col("high")})
            at, after, before = F.col("mid"), F.col("mid") + 1, F.col("mid") - 1
            up, down = (F.col("true"), ~F.col("true")) if k == ANTI else (~F.col("true"), F.col("true"))
            further = kept(both.select("pivot", "first", "last", F.when(F.col("open") & up, at if k == ANTI else after).otherwise(F.col("low")).alias("low"),
                F.when(F.col("open") & down, before if k == ANTI else at).otherwise(F.col("high")).alias("high")), "boundary")
            forget(state)
            state = further
        return state.where(F.col("low").between(F.col("first"), F.col("last"))).select("pivot", F.col("low").alias("bound"))


def pivot_table(topics: DataFrame, labels: DataFrame, classes: DataFrame, future: DataFrame, past: DataFrame, scopes: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """One row for each pivot with an edge at a threshold: period, labels, classes and both sides' measures."""
    key = ["pivot", "beta_idx"]
    side = lambda df, s: df.select(*key, *(F.col(c).alias(f"{c}_{s}") for c in ("live", "revol", "pevol_edge", "split", "conv")))
    none = F.array().cast("array<string>")
    df = side(future, "future").join(side(past, "past"), key, "full_outer").fillna(0, ["live_future", "live_past"])
    df = df.join(classes, key, "left")
    for scope in scopes or ():
        df = df.join(scope, key, "left")
    df = df.withColumns({c: F.coalesce(c, none) for c in df.columns if c in (*CLASSES.values(), "labels_future", "labels_past")})
    own = labels.join(topics.select("topic_id"), "topic_id").select(F.col("topic_id").alias("pivot"), "labels")
    return df.join(own, "pivot").withColumn("period", F.shiftright("pivot", 32).cast("int"))
