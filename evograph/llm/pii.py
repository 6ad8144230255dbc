"""Personal data by weak supervision, in DataFrame operations alone.

Patterns propose spans of a text: the four base kinds (email, ip, card, phone), which always stay, and four further
kinds (idnum, iban, spoken, person). Labelers vote for, against or not at all on each: the strict shape, a checksum or
range, a gazetteer, words of its kind shortly before it, and words before it that speak of other numbers. The votes are counted by
pattern of votes over the whole table; expectation-maximisation on those counts estimates, without any labelled row,
how reliable each labeler is for personal and for other spans. The posteriors so gained train a logistic span classifier
on kind, votes and length. It is compiled into one column and decides about the spans beyond the base.

On tables that hold nothing beyond the base kinds, the classifier adds nothing; its scores stand beside every span.

The table of counts has at most 8 kinds x 3^5 votes x 4 length classes = 7,776 rows however large the input is; only it
reaches the driver, where the two fits run. Texts are read once and never shuffled.

Defined results: a null or empty text has no spans; rows with equal ids are answered row by row; an empty table gives
an empty table (the fits then keep their starting values); further columns are ignored. Positions are code points.
Patterns use no repeated groups over unbounded text, so that very long runs neither recurse nor take quadratic time.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evograph.llm.common import STRETCH, let, part, pieces, running, span_sql, written

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "idnum", "iban", "spoken", "person")
LABELERS = ("shape", "checksum", "gazetteer", "context", "other")

# Gazetteers, context words and titles. Generic top-level domains (any two letters count as a country's); frequent given
# names of the four languages, from common knowledge; countries with IBANs.
TOP_DOMAINS = "com org net edu gov mil int info biz name pro aero coop museum arpa mobi jobs travel app dev online site shop xyz cloud tech blog".split()
FIRST_NAMES = (
    "James Mary John Patricia Robert Jennifer Michael Linda William Elizabeth David Barbara Richard Susan Joseph Jessica Thomas Sarah Charles Karen "
    "Christopher Nancy Daniel Lisa Matthew Margaret Anthony Betty Mark Sandra Donald Ashley Steven Kimberly Paul Emily Andrew Donna Joshua Michelle "
    "Kenneth Carol Kevin Amanda Brian Dorothy George Melissa Edward Deborah Ronald Stephanie Timothy Rebecca Jason Laura Jeffrey Helen Ryan Sharon "
    "Maria Anna Peter Hans Klaus Ursula Wolfgang Monika Jürgen Petra Stefan Sabine Andreas Renate Heinz Helga Werner Karin Uwe Brigitte Dieter Ingrid "
    "Pierre Jean Marie Michel Nathalie Philippe Isabelle Alain Sylvie Patrick Catherine Nicolas Françoise Christophe Martine Laurent Valérie Julien Sophie "
    "Carlos José Juan Luis Carmen Antonio Manuel Francisco Josefa Javier Dolores Miguel Pilar Ángel Teresa Rafael Rosa Pedro Cristina Alejandro Lucía"
).split()
COUNTRIES = "AD AT BE BG CH CY CZ DE DK EE ES FI FR GB GR HR HU IE IS IT LI LT LU LV MC MT NL NO PL PT RO SE SI SK SM".split()
OWN_WORDS = {
    "email": "e-?mail|contact|write|mailto|kontakt|correo|courriel", "ip": r"\bip\b|address|host|server|login|client",
    "card": "card|visa|credit|payment|karte|tarjeta|carte", "phone": "phone|tel|call|mobile|fax|telefon|móvil",
    "idnum": r"ssn|social|security|phone|tel|call|\bid\b", "iban": "iban|bank|account|konto|cuenta|compte",
    "spoken": "e-?mail|contact|write|reach", "person": r"name|dear|contact|author|signed|\bby\b|mr|mrs|herr|frau",
}
OTHER_WORDS = r"order|invoice|isbn|issn|version|part|serial|ticket|page|section|example"
TITLES = "Mr|Mrs|Ms|Dr|Prof|Herr|Frau|Mme|Monsieur|Señor|Señora"

#: A mark that stands for an inner separator, one code point for one, so that positions hold.
MARK = "\x01"
_WORDS = r"[A-Za-z0-9._%+\x01-]"
PATTERNS = {
    "email": rf"(?:(?<!{_WORDS})|\G){_WORDS}++@[A-Za-z0-9-]++\x01[A-Za-z0-9\x01-]++",
    "ip": r"(?=[0-9])(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9][0-9\x01]{13,}+",
    "phone": r"\+[0-9][\x20().0-9-]{8,}[0-9]",
    "idnum": r"(?=[(0-9])(?<![0-9A-Za-z.+-])\(?[0-9]{3}\)?[ .-][0-9]{2,3}[ .-][0-9]{4}(?![0-9A-Za-z-])",
    "iban": r"(?=[A-Z])(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}(?![0-9A-Za-z])",
    "spoken": r"(?<![A-Za-z0-9._-])[A-Za-z0-9._-]{1,64}+ ?(?:\(at\)|\[at\]) ?[A-Za-z0-9-]{1,63}+ ?(?:\(dot\)|\[dot\]|\.) ?[A-Za-z]{2,12}(?![A-Za-z0-9])",
    "person": rf"(?=\p{{Lu}})(?<![\p{{L}}0-9])(?:(?:{TITLES})\.? |(?:{'|'.join(FIRST_NAMES)}) )\p{{Lu}}\p{{Ll}}{{1,30}}(?: \p{{Lu}}\p{{Ll}}{{1,30}})?(?![\p{{L}}0-9])",
}
#: A text without any of these holds no match of the kind. Patterns look at one character first, before lists of words or what stands before it.
NEEDS = {"email": ("@",), "phone": ("+",), "ip": (".",), "spoken": ("(at)", "[at]")}


def _marked(text: Column, between: str) -> Column:
    """The text with MARK in place of the characters that the pattern finds, and none that was there before."""
    clean = F.when(F.contains(text, F.lit(MARK)), F.replace(text, F.lit(MARK), F.lit("\x02"))).otherwise(text)
    return F.regexp_replace(clean, between, MARK)


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the card checksum."""
    every = F.filter(F.split(F.reverse(digits), ""), lambda c: c != "")
    value = lambda c, i: F.when(i % 2 == 0, c.cast("int")).otherwise((c.cast("int") * 2).cast("int") - F.when(c.cast("int") > 4, 9).otherwise(0))
    return F.aggregate(F.transform(every, value), F.lit(0), lambda a, v: a + v) % 10 == 0


def _iban_holds(x: Column) -> Column:
    turned = F.filter(F.split(F.concat(F.substr(x, F.lit(5)), F.substring(x, 1, 4)), ""), lambda c: c != "")
    step = lambda a, c: F.when(c.rlike("[0-9]"), (a * 10 + c.cast("int")) % 97).otherwise((a * 100 + F.ascii(c) - 55) % 97)
    return F.aggregate(turned, F.lit(0), step) == 1


def _passes(kind: str, x: Column) -> Column:
    """What a match of a base kind has to fulfil."""
    part = "0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])"
    if kind == "ip":
        return x.rlike(rf"\A{part}\.{part}\.{part}\.{part}\z")
    if kind == "card":
        return F.length(_digits(x)).between(14, 19) & luhn(_digits(x))
    if kind == "phone":
        return F.length(_digits(x)).between(10, 15)
    return F.lit(True)


def _vote(yes: Column, no: Column | None = None) -> Column:
    against = F.lit(0) if no is None else F.when(no, -1).otherwise(0)
    return F.when(yes, 1).otherwise(against)


def _votes(kind: str, x: Column, before: Column) -> list[Column]:
    """In the order of LABELERS; the regex, gazetteer and context labelers of a kind."""
    domain = F.lower(F.regexp_extract(x, r"([A-Za-z]+)\z", 1))
    known = domain.isin(*TOP_DOMAINS) | (F.length(domain) == 2)
    d = _digits(x)
    shape = {
        "email": _vote(x.rlike(r"\A[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}@"), F.length(x) > 254), "ip": _vote(~x.rlike(r"(\A|\.)0[0-9]"), x.rlike(r"(\A|\.)0[0-9]")),
        "card": _vote(F.length(d).isin(15, 16)), "phone": _vote(x.rlike(r"\A\+[0-9]{1,3}[ (-]"), x.rlike(r"\.\.|--|\)\)")),
        "idnum": _vote(x.rlike(r"\A[0-9]{3}-[0-9]{2}-[0-9]{4}\z|\A\([0-9]{3}\) [0-9]{3}-[0-9]{4}\z"), x.rlike(r"\A[0-9]{3} [0-9]{2} ")), "iban": _vote(F.length(x).between(15, 34)),
        "spoken": _vote(x.rlike(r"[(\[](?:at)[)\]]")), "person": _vote(x.rlike(r"\A\p{Lu}\p{Ll}+\.? \p{Lu}\p{Ll}{2,}")),
    }[kind]
    checksum = {
        "ip": _vote(x.rlike(r"\A[1-9]"), x.rlike(r"\A(?:0|127)\.|255\.255")), "card": _vote(luhn(d), ~luhn(d)), "iban": _vote(_iban_holds(x), ~_iban_holds(x)),
        "idnum": _vote((F.length(d) == 9) & ~d.rlike(r"\A(?:000|666|9)|\A...00|0000\z"), d.rlike(r"\A(?:000|666)|0000\z")),
    }.get(kind, F.lit(0))
    gazetteer = {
        "email": _vote(known), "spoken": _vote(known, ~known), "card": _vote(d.rlike(r"\A[3-6]"), d.rlike(r"\A[0189]")),
        "phone": _vote(d.rlike(r"\A(?:1|7|20|27|3[0-469]|4[0-9]|5[0-8]|6[0-6]|8[1246]|9[0-58])")), "iban": _vote(F.substring(x, 1, 2).isin(*COUNTRIES), ~F.substring(x, 1, 2).isin(*COUNTRIES)),
        "person": _vote(F.regexp_extract(x, r"(\p{Lu}\p{Ll}+) \p{Lu}", 1).isin(*FIRST_NAMES)),
    }.get(kind, F.lit(0))
    return [shape, checksum, gazetteer, _vote(before.rlike(f"(?i)(?:{OWN_WORDS[kind]})")), F.when(before.rlike(f"(?i)(?:{OTHER_WORDS})"), -1).otherwise(0)]


def candidates(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """`row` (a struct of the columns to keep) and `cands`: an array of start, rank (place of the kind), end, kind, length class and votes.

    All work grows in proportion to the text, however many matches it holds: positions are running totals of the lengths of the matches
    and of the pieces between them, and what a labeler reads is a match and the pieces before it, never a part cut from the text by position.
    """
    df = docs.select(F.struct(*keep).alias("row"), F.coalesce(F.col("text"), F.lit("")).alias("t"))
    seen = {
        "email": _marked(F.col("t"), r"(?<=[A-Za-z0-9-])\.(?=[A-Za-z0-9-])"),
        "card": _marked(F.col("t"), r"(?<=[0-9])[\x20-](?=[0-9])"),
    }
    # A kind that marks separators works on a copy, made only for texts that can hold a match.
    df = df.withColumns({
        "s_email": F.when(F.contains(F.col("t"), F.lit("@")), seen["email"]),
        "s_card": F.when(F.col("t").rlike("[0-9]" + r"[\x20-]?[0-9]" * 13), seen["card"]),
    })
    needed = lambda k: reduce(lambda a, b: a | b, (F.contains(F.col("t"), F.lit(x)) for x in NEEDS[k]))
    source = {k: F.col(f"s_{k}") if k in seen else F.when(needed(k), F.col("t")) if k in NEEDS else F.col("t") for k in KINDS}
    df = df.withColumns({f"m_{k}": F.regexp_extract_all(source[k], F.lit(PATTERNS[k]), F.lit(0)) for k in KINDS})
    df = df.withColumns({f"p_{k}": F.when(F.size(f"m_{k}") > 0, F.split(source[k], PATTERNS[k], -1)) for k in KINDS})

    def steps(kind: str) -> Column:
        return F.when(F.size(f"m_{kind}") > 0, F.transform(f"m_{kind}", lambda m, i: (F.length(m) + F.length(F.get(F.col(f"p_{kind}"), i))).cast("long")))

    df = df.withColumns({f"d_{k}": steps(k) for k in KINDS})
    df = df.withColumns({f"e_{k}": F.when(F.size(f"m_{k}") > 0, running(F.col(f"d_{k}"))) for k in KINDS})

    def judged(kind: str) -> Column:
        def one(m: Column, i: Column) -> Column:
            x = F.replace(m, F.lit(MARK), F.lit(".")) if kind == "email" else m
            end = F.get(F.col(f"e_{kind}"), i).cast("int")
            piece = lambda k: F.coalesce(F.get(F.col(f"p_{kind}"), k), F.lit(""))
            before = F.right(F.concat(F.right(piece(i - 1), F.lit(CONTEXT)), F.lit(" "), F.right(piece(i), F.lit(CONTEXT))), F.lit(CONTEXT))
            votes = [v.cast("int").alias(n) for n, v in zip(LABELERS, _votes(kind, x, before), strict=True)]
            size = F.least(F.lit(3), F.floor(F.length(m) / 10)).cast("int")
            return F.struct((end - F.length(m)).alias("start"), F.lit(KINDS.index(kind)).alias("rank"), end.alias("end"), F.lit(kind).alias("kind"), size.alias("size"), F.struct(*votes).alias("votes"), _passes(kind, x).alias("holds"))

        found = F.transform(f"m_{kind}", one)
        held = F.filter(found, lambda c: c["holds"]) if kind in BASE else found
        return F.when(F.size(f"m_{kind}") > 0, held).otherwise(F.array().cast(_CANDS))

    df = df.select("row", F.sort_array(F.concat(*(judged(k) for k in BASE))).alias("base"), F.concat(*(judged(k) for k in KINDS[len(BASE):])).alias("more"))
    # What lies over a base span is that span's matter. Base spans are looked through by groups of neighbours.
    group = lambda k: F.slice("base", k * STRETCH + 1, STRETCH)
    groups = F.transform(F.sequence(F.lit(0), F.floor((F.size("base") - 1) / STRETCH).cast("int")), lambda k: F.struct(
        F.get(F.col("base"), k * STRETCH)["start"].alias("start"), F.array_max(F.transform(group(k), lambda b: b["end"])).alias("end"), F.transform(group(k), lambda b: F.struct(b["start"], b["end"])).alias("spans")))
    over = lambda c: lambda x: (x["start"] < c["end"]) & (c["start"] < x["end"])
    apart = let(groups, lambda all_of: F.filter("more", lambda c: ~F.exists(all_of, lambda g: over(c)(g) & F.exists(g["spans"], over(c)))))
    cands = F.when(F.size("more") == 0, F.col("base")).when(F.size("base") == 0, F.sort_array("more")).otherwise(F.sort_array(F.concat("base", apart)))
    return df.select("row", cands.alias("cands"))


#: How many characters before a match the context labelers read: of the piece of text before it, and of the one before the match before.
CONTEXT = 40
_CANDS = "array<struct<start:int,rank:int,end:int,kind:string,size:int,votes:struct<" + ",".join(f"{n}:int" for n in LABELERS) + ">,holds:boolean>>"


def vote_counts(found: DataFrame) -> list[tuple]:
    """(kind, size, votes..., count), sorted: of bounded length, see above."""
    one = found.select(F.explode("cands").alias("c"))
    cells = one.groupBy("c.kind", "c.size", *(F.col(f"c.votes.{n}").alias(n) for n in LABELERS)).count()
    return sorted(tuple(r) for r in cells.collect())


def estimate(cells: list[tuple], rounds: int = 50) -> list[float]:
    """For each cell the posterior that its spans are personal data.

    Two classes; labelers are independent in each; a kind has its own prior. Starts from labelers that are right more
    often than not. Pseudo-counts keep rates off 0 and 1.
    """
    rates = {(j, y): {v: (0.6 if v == (1 if y else -1) else 0.2) for v in (-1, 0, 1)} for j in range(len(LABELERS)) for y in (0, 1)}
    prior = dict.fromkeys(KINDS, 0.5)
    post = [0.5] * len(cells)
    for _ in range(rounds):
        for n, (kind, _, *votes, _) in enumerate(cells):
            like = [1 - prior[kind], prior[kind]]
            for y in (0, 1):
                for j, v in enumerate(votes):
                    like[y] *= rates[j, y][v]
            post[n] = like[1] / sum(like)
        weight = {k: 2.0 for k in KINDS}
        mine = {k: 1.0 for k in KINDS}
        seen = {key: dict.fromkeys((-1, 0, 1), 1.0) for key in rates}
        for j in range(len(LABELERS)):  # the start counts for a few observations, so that the classes can't change places
            seen[j, 1][1] += 4
            seen[j, 0][-1] += 4
        for p, (kind, _, *votes, count) in zip(post, cells, strict=True):
            weight[kind] += count
            mine[kind] += count * p
            for j, v in enumerate(votes):
                seen[j, 1][v] += count * p
                seen[j, 0][v] += count * (1 - p)
        prior = {k: mine[k] / weight[k] for k in KINDS}
        rates = {key: {v: c / sum(s.values()) for v, c in s.items()} for key, s in seen.items()}
    return post


def _features(kind: str, size: int, votes: tuple) -> list[float]:
    return [1.0, *(float(kind == k) for k in KINDS), size / 3, *(float(v == 1) for v in votes), *(float(v == -1) for v in votes)]


def train(cells: list[tuple], post: list[float], rounds: int = 300, step: float = 1.0) -> list[float]:
    """Weights of the logistic span classifier, by gradient descent on the posteriors, cells weighted by the log of their counts."""
    rows = [(_features(k, s, tuple(v)), p, math.log1p(c)) for (k, s, *v, c), p in zip(cells, post, strict=True)]
    total = sum(c for *_, c in rows) or 1.0
    weights = _features("", 0, ())[:1] + [0.0] * (len(KINDS) + 1) + [1.0] * len(LABELERS) + [-1.0] * len(LABELERS)
    weights[0] = -0.5
    for _ in range(rounds):
        slope = [1e-3 * w for w in weights]
        for x, p, c in rows:
            miss = c / total * (1 / (1 + math.exp(-sum(a * b for a, b in zip(weights, x, strict=True)))) - p)
            slope = [g + miss * v if v else g for g, v in zip(slope, x, strict=True)]
        weights = [w - step * g for w, g in zip(weights, slope, strict=True)]
    return weights


def score(c: Column, weights: list[float]) -> Column:
    """The classifier as a column over one candidate."""
    w = iter(round(x, 6) for x in weights)
    total = F.lit(next(w))
    for k in KINDS:
        total = total + F.when(c["kind"] == k, next(w)).otherwise(0.0)
    total = total + c["size"] / 3 * next(w)
    for sign in (1, -1):
        for n in LABELERS:
            total = total + F.when(c["votes"][n] == sign, next(w)).otherwise(0.0)
    return 1 / (1 + F.exp(-total))


def _accepted(weights: list[float], threshold: float) -> Column:
    return F.filter("cands", lambda c: (c["rank"] < len(BASE)) | (score(c, weights) >= threshold))


def fitted(found: DataFrame) -> list[float]:
    """The classifier of a table of candidates."""
    cells = vote_counts(found)
    return train(cells, estimate(cells))


def spans(docs: DataFrame, threshold: float = 0.5, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """`row` (a struct of the columns to keep) and `spans`: array of start, rank, end, kind and score of the base spans and those the classifier accepts."""
    found = written(candidates(docs, keep), "pii-candidates")
    weights = fitted(found)
    span = lambda c: F.struct(c["start"], c["rank"], c["end"], c["kind"], F.round(score(c, weights), 4).alias("score"))
    return found.select("row", F.transform(_accepted(weights, threshold), span).alias("spans"))


def joined(found: Column) -> Column:
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(found, lambda c: F.concat_ws(":", c["kind"], c["start"], c["end"])), ",")


def digests(docs: DataFrame) -> DataFrame:
    """The contract's columns, the number of spans that the classifier added, and the least score of a span."""
    df = spans(docs)
    count = lambda k: F.size(F.filter("spans", lambda c: c["kind"] == k)).cast("long").alias(f"n_{k}")
    base = F.filter("spans", lambda c: c["rank"] < len(BASE))
    added = F.size(F.filter("spans", lambda c: c["rank"] >= len(BASE))).cast("long").alias("n_added")
    return df.select("row.doc_id", *(count(k) for k in BASE), F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"), added, F.array_min(F.transform("spans", lambda c: c["score"])).alias("least_score"))


def masked(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """The documents with every span of `text` replaced by its kind in angle brackets; overlapping spans become one.

    All other columns stay, whatever their names. Texts are searched once: the rows with their candidates are a table in the shared folder, from
    which the classifier is fitted and the texts are masked. Null texts stay null.
    """
    found = written(candidates(docs, tuple(docs.columns)), "pii-rows")
    df = found.select("row", _accepted(fitted(found), threshold).alias("spans"))

    def clean(b: Column) -> Column:
        def kept(c: Column, i: Column) -> Column:
            """The text between the spans before and this one, and its mark; nothing for a span that starts within those before."""
            last = F.coalesce(F.get(b["upto"], i - 1), F.lit(0).cast("long"))
            return F.when(c["start"] >= last, F.concat(part(b["cut"], last, c["start"]), F.lit("<"), F.upper(c["kind"]), F.lit(">"))).otherwise("")

        return F.array_join(F.concat(F.transform("spans", kept), F.array(part(b["cut"], F.element_at(b["upto"], -1), F.length("row.text")))), "")

    upto = running(F.transform("spans", lambda c: c["end"].cast("long")), F.array_max, F.greatest)
    text = F.when(F.size("spans") > 0, let(F.struct(upto.alias("upto"), pieces(F.col("row.text")).alias("cut")), clean)).otherwise(F.col("row.text"))
    return df.select(F.col("row").withField("text", text).alias("row")).select("row.*")


def oracle_base() -> str:
    """The base columns in DuckDB's SQL, for texts without control characters.

    DuckDB's expressions have no possessive repeats and need none. Positions come from the lengths of matches and of the pieces between them.
    """
    kinds = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", "card": r"[0-9](?:[\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    digits = "regexp_replace(x, '[^0-9]', '', 'g')"
    luhn = f"list_sum(list_transform(range(1, length({digits}) + 1), lambda i: CASE WHEN i % 2 = 1 THEN {digits}[-i]::INT ELSE {digits}[-i]::INT * 2 - CASE WHEN {digits}[-i]::INT > 4 THEN 9 ELSE 0 END END)) % 10 = 0"
    holds = {"email": "true", "ip": "len(list_filter(string_split(x, '.'), lambda q: q::HUGEINT > 255)) = 0", "card": f"length({digits}) BETWEEN 14 AND 19 AND {luhn}", "phone": f"length({digits}) BETWEEN 10 AND 15"}
    return span_sql(kinds, {k: f"CASE WHEN {v} THEN true ELSE false END" for k, v in holds.items()})
