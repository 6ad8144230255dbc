"""Secret scans: fixed patterns, and a battery of randomness tests with false-discovery control.

The base patterns (assign, access, hex) always count. Every further run of 20 or more key characters that holds no base span is
a candidate `random`. Its encoding is inferred from its characters (hex and base36 in either case, base32, base64; digits alone are
taken for numbers and never for keys), and three tests ask whether it could be drawn evenly from that encoding's alphabet:
chi-squared uniformity of the symbols, the number of runs above and below the alphabet's middle, and the
serial correlation of neighbours. Their p-values combine by Fisher's method into p_random.

Two things make a candidate a secret. The battery does not reject randomness (p_random > ALPHA). And the same battery, held against the
text around it, rejects that the candidate is text: the null's symbols come from the corpus' own pairs of neighbouring characters, letters folded to
the case of the alphabet. Under it the uniformity statistic is expected to be far larger; runs of one class of characters
(capitals, small letters, digits, signs) are long, and changes between them few; and neighbours are correlated as in the corpus. The three p-values combine
into p_text by weighted Bonferroni, which holds however they depend on each other. Benjamini and
Hochberg's procedure at level FDR runs over p_text within each class of length, as a short string can reach small p-values
less easily than a long one. p-values are rounded up to a grid of powers, so the
procedure needs counts by class and grid step only: a few thousand rows for any input.

Texts are read once: the same pass finds spans, statistics and the corpus' counts of characters. All go to tables in the shared folder.

Defined results: a null or empty text has no spans; rows with equal ids are answered row by row; an empty table gives
an empty table; further columns are ignored. Positions are code points.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from evograph.llm.common import span_sql, written

BASE = ("assign", "access", "hex")
ALPHA = 1e-4
FDR = 0.01
LEAST = 20
#: Shares of the level that go to uniformity, changes of class, and correlation, when a candidate is held against text.
SHARES = (0.5, 0.4, 0.1)
#: So many of a text's neighbours differ in class at least, whatever the corpus: names with a number in them are text.
LEAST_CHANGES = 0.02
#: Steps of the grid of p-values for each power of ten, and the smallest power.
STEPS, POWERS = 20, 60

# The alphabets that are told apart, from narrow to wide.
ALPHABETS = {
    "decimal": "0123456789",
    "hex": "0123456789abcdef",
    "hex_upper": "0123456789ABCDEF",
    "base32": "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567",
    "base36": "0123456789abcdefghijklmnopqrstuvwxyz",
    "base36_upper": "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "base64": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/-_",
}
#: Base 64 has 64 symbols in use: either of two pairs of signs.
SYMBOLS = {"decimal": 10, "hex": 16, "hex_upper": 16, "base32": 32, "base36": 36, "base36_upper": 36, "base64": 64}

_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
# The keys' last letters; a text without one of these holds no assignment.
_HINT = re.compile(r"""(?:word|wd|ret|ken|key)["']?\x20*[:=]""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{32,}")
_RUN = re.compile(rf"[A-Za-z0-9+/_-]{{{LEAST},}}={{0,2}}")


def base_spans(text: str) -> list[tuple[int, int, int, str]]:
    """(start, rank, end, kind), sorted: leftmost matches of each kind that are long enough."""
    found = []
    if _HINT.search(text):
        found += [(m.start(), 0, m.end(), "assign") for m in _ASSIGN.finditer(text) if len(m[2]) >= 8]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end(), "access") for m in _ACCESS.finditer(text) if m.end() - m.start() >= 16]
    found += [(m.start(), 2, m.end(), "hex") for m in _HEX.finditer(text)]
    return sorted(found)


def infer(token: str) -> str:
    """The narrowest alphabet that holds all symbols."""
    held = set(token.rstrip("="))
    return next((k for k, a in ALPHABETS.items() if held <= set(a)), "base64")


def _normal_tail(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


def changes(token: str) -> int:
    """How many neighbours differ in class: capitals, small letters, digits, signs."""
    kinds = [1 if c.isdigit() else 2 if c.isupper() else 3 if c.islower() else 4 for c in token]
    return sum(a != b for a, b in zip(kinds, kinds[1:], strict=False))


def battery(token: str) -> tuple[str, int, float, float, float, float, float, float]:
    """encoding, length, chi-squared statistic, its p, the runs' p, the serial correlation and its p, and Fisher's combination."""
    encoding = infer(token)
    place = {c: i for i, c in enumerate(ALPHABETS[encoding])}
    if encoding == "base64":
        place |= {"-": 62, "_": 63}
    x = np.array([place[c] for c in token.rstrip("=") if c in place])
    n, k = len(x), SYMBOLS[encoding]
    chi = float(((np.bincount(x, minlength=k) - n / k) ** 2).sum() * k / n)
    # Wilson and Hilferty's normal approximation; both tails, as far too even is no chance either.
    p_chi = _normal_tail(((chi / (k - 1)) ** (1 / 3) - (1 - 2 / (9 * (k - 1)))) / math.sqrt(2 / (9 * (k - 1))))
    high = x >= k / 2
    a, b = int(high.sum()), int(n - high.sum())
    if a and b:
        mean = 1 + 2 * a * b / n
        var = (mean - 1) * (mean - 2) / (n - 1)
        p_runs = _normal_tail((1 + int((high[1:] != high[:-1]).sum()) - mean) / math.sqrt(var)) if var > 0 else 1.0
    else:
        p_runs = 2.0 ** (1 - n)
    d = x - x.mean()
    spread = float((d * d).sum())
    lag = float((d[1:] * d[:-1]).sum()) / spread + 1 / n if spread else 1.0
    p_serial = _normal_tail(lag * math.sqrt(n)) if spread else 0.0
    logs = -2 * sum(math.log(max(p, 1e-300)) for p in (p_chi, p_runs, p_serial))
    half = logs / 2  # the tail of chi-squared with six degrees of freedom
    return encoding, n, chi, p_chi, p_runs, lag, p_serial, min(1.0, math.exp(-half) * (1 + half + half * half / 2)) if half < 700 else 0.0


_SPAN = "struct<start:int,rank:int,end:int,kind:string>"
_FOUND = f"doc_id long, base array<{_SPAN}>, cands array<struct<start:int,end:int,encoding:string,n:int,chi:double,changes:int,lag:double,p_random:double>>, pairs array<long>"
_ARROW = pa.schema([
    ("doc_id", pa.int64()),
    ("base", pa.list_(pa.struct([("start", pa.int32()), ("rank", pa.int32()), ("end", pa.int32()), ("kind", pa.string())]))),
    ("cands", pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("encoding", pa.string()), ("n", pa.int32()), ("chi", pa.float64()), ("changes", pa.int32()), ("lag", pa.float64()), ("p_random", pa.float64())]))),
    ("pairs", pa.list_(pa.int64())),
])


def _found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For each row its base spans and candidates; after the last row of a task its counts of pairs of neighbouring characters up to 127."""
    pairs, seen = np.zeros(1 << 16, np.int64), False
    for batch in batches:
        ids, texts = batch.column(0), batch.column(1).to_pylist()
        if not texts:
            continue
        seen = True
        joined = np.frombuffer(b"\n".join(batch.column(1).fill_null("").cast(pa.binary()).to_pylist()), np.uint8).astype(np.int32)
        pairs += np.bincount(joined[:-1] << 8 | joined[1:], minlength=1 << 16)
        base, cands = [], []
        for text in texts:
            text = text or ""
            spans = base_spans(text)
            base.append([dict(zip(("start", "rank", "end", "kind"), s, strict=True)) for s in spans])
            mine = []
            for m in _RUN.finditer(text):
                if not any(s < m.end() and m.start() < e for s, _, e, _ in spans):
                    encoding, n, chi, _, _, lag, _, p = battery(m.group())
                    mine.append({"start": m.start(), "end": m.end(), "encoding": encoding, "n": n, "chi": chi, "changes": changes(m.group().rstrip("=")), "lag": lag, "p_random": p})
            cands.append(mine)
        yield pa.RecordBatch.from_arrays([ids.cast(pa.int64()), *(pa.array(c, f.type) for c, f in zip((base, cands, [None] * len(texts)), list(_ARROW)[1:], strict=True))], schema=_ARROW)
    if seen:
        yield pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip((None, None, None, pairs.reshape(256, 256)[:128, :128].ravel().tolist()), _ARROW, strict=True)], schema=_ARROW)


def _places(encoding: str) -> np.ndarray:
    """For each character up to 127 its place in the alphabet, or -1; letters count in either case unless the alphabet has both."""
    alphabet, out = ALPHABETS[encoding], np.full(128, -1)
    for i, c in enumerate(alphabet):
        for x in (c,) if encoding == "base64" else (c.lower(), c.upper()):
            out[ord(x)] = i
    if encoding == "base64":
        for c, i in (("+", 62), ("-", 62), ("/", 63), ("_", 63)):
            out[ord(c)] = i
    return out


_CLASSES = np.array([1 if chr(c).isdigit() else 2 if chr(c).isupper() else 3 if chr(c).islower() else 4 for c in range(128)])


def model(pairs: np.ndarray) -> dict[str, tuple[float, float, float, float, float]]:
    """What text looks like in each encoding, from counts of pairs (128 by 128).

    Of n symbols the uniformity statistic has the mean a + n b and the variance n c (and what even draws have, 2(k-1)), with shares p of the symbols and
    e = p - 1/k: a = k(1 - sum p^2), b = k sum e^2, c = 4 k^2 (sum p e^2 - (sum p e)^2). Then the share of neighbours that differ in class, and
    the correlation of neighbours' places.
    """
    out = {}
    for name in ALPHABETS:
        k, place = SYMBOLS[name], _places(name)
        held = np.flatnonzero(place >= 0)
        table = np.full((k, k), 1 / k)  # one pair of each symbol for a start
        np.add.at(table, (place[held][:, None].repeat(len(held), 1), place[held][None, :].repeat(len(held), 0)), pairs[np.ix_(held, held)])
        table /= table.sum()
        p = (table.sum(0) + table.sum(1)) / 2
        e = p - 1 / k
        x = np.arange(k)
        spread = float((p * x * x).sum() - (p * x).sum() ** 2)
        lag = float((table * np.outer(x, x)).sum() - (table.sum(1) * x).sum() * (table.sum(0) * x).sum()) / max(spread, 1e-9)
        inner = pairs[np.ix_(held, held)]
        differ = inner[_CLASSES[held][:, None] != _CLASSES[held][None, :]].sum() / max(1, inner.sum())
        out[name] = (k * (1 - float((p * p).sum())), k * float((e * e).sum()), 4 * k * k * (float((p * e * e).sum()) - float((p * e).sum()) ** 2), min(0.9, max(LEAST_CHANGES, float(differ))), max(-0.9, min(0.9, lag)))
    return out


def background(pairs: DataFrame) -> dict[str, tuple[float, float, float, float, float]]:
    """The model of the whole corpus; 16,384 sums reach the driver."""
    rows = pairs.select(F.posexplode("pairs").alias("c", "n")).groupBy("c").agg(F.sum("n").alias("n")).where("n > 0").collect()
    count = np.zeros(128 * 128)
    for r in rows:
        count[r["c"]] = r["n"]
    return model(count.reshape(128, 128))


def decided(found: DataFrame, text: dict[str, tuple], fdr: float = FDR) -> DataFrame:
    """The candidates (doc_id, row, start, end, encoding, p_random, p_text) that are secrets. found: with a column row; text: the model."""
    one = found.select("row", "doc_id", F.explode("cands").alias("c")).select("row", "doc_id", "c.*").where("encoding <> 'decimal'")
    pick = lambda i: F.element_at(F.create_map(*(F.lit(x) for k, v in text.items() for x in (k, float(v[i])))), F.col("encoding"))
    symbols = F.element_at(F.create_map(*(F.lit(x) for k, v in SYMBOLS.items() for x in (k, float(v)))), F.col("encoding"))
    n, steps = F.col("n"), F.col("n") - 1
    # Natural logs of bounds from above, which keep the control: of the normal law's tails, and Chernoff's of the binomial law's.
    z = (F.col("chi") - pick(0) - n * pick(1)) / F.sqrt(n * pick(2) + 2 * (symbols - 1))
    even = F.when(z < 0, -(z * z) / 2 - math.log(2)).otherwise(0.0)
    share, usual = F.least(F.col("changes") / steps, F.lit(1.0)), pick(3)
    rest = F.when(share < 1, (1 - share) * F.log((1 - share) / (1 - usual))).otherwise(0.0)
    often = F.when(share > usual, -steps * (share * F.log(share / usual) + rest)).otherwise(0.0)
    apart = (F.col("lag") - pick(4)) * F.sqrt(n.cast("double"))
    log_p = F.least(F.lit(0.0), *(x - math.log(w) for x, w in zip((even, often, -(apart * apart) / 2), SHARES, strict=True))) / math.log(10)
    one = one.withColumn("step", F.least(F.lit(STEPS * POWERS), F.floor(-log_p * STEPS)).cast("int")).withColumn("p_text", F.pow(F.lit(10.0), -F.col("step") / STEPS))
    one = one.withColumn("class", F.least(F.lit(8), F.floor(F.log2(n / LEAST) * 2)).cast("int"))
    counts = one.groupBy("class", "step").count()
    run = W.partitionBy("class")
    counts = counts.withColumns({"rank": F.sum("count").over(run.orderBy(F.desc("step"))), "all": F.sum("count").over(run)})
    passed = F.pow(F.lit(10.0), -F.col("step") / STEPS) <= F.col("rank") / F.col("all") * fdr
    limits = counts.where(passed).groupBy("class").agg(F.min("step").alias("least"))  # nine rows at most
    return one.join(F.broadcast(limits), "class").where((F.col("step") >= F.col("least")) & (F.col("p_random") > ALPHA)).drop("class", "step", "least")


def spans(docs: DataFrame, fdr: float = FDR) -> DataFrame:
    """doc_id, spans: array of start, rank, end, kind."""
    every = written(docs.select("doc_id", "text").mapInArrow(_found, _FOUND).withColumn("row", F.monotonically_increasing_id()), "secret-candidates")
    found, text = every.where("base IS NOT NULL"), background(every.where("pairs IS NOT NULL"))
    span = F.struct(F.col("start"), F.lit(len(BASE)).alias("rank"), F.col("end"), F.lit("random").alias("kind"))
    more = decided(found, text, fdr).groupBy("row").agg(F.collect_list(span).alias("_more"))  # of one text each
    both = F.sort_array(F.concat(F.coalesce(F.col("base"), F.array().cast(f"array<{_SPAN}>")), F.coalesce("_more", F.array().cast(f"array<{_SPAN}>"))))
    return found.select("row", "doc_id", "base").join(more, "row", "left").select("doc_id", both.alias("spans"))


def digests(docs: DataFrame) -> DataFrame:
    """The contract's columns."""
    joined = lambda of: F.array_join(F.transform(of, lambda c: F.concat_ws(":", c["kind"], c["start"], c["end"])), ",")
    count = lambda k: F.size(F.filter("spans", lambda c: c["kind"] == k)).cast("long").alias(f"n_{k}")
    base = F.filter("spans", lambda c: c["rank"] < len(BASE))
    return spans(docs).select("doc_id", *(count(k) for k in BASE), F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))


def oracle_base() -> str:
    """The base columns in DuckDB's SQL. Letters of the keys are written in either case, as its engine's own folding goes beyond ASCII."""
    either = lambda word: "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)
    keys = "|".join(either(w) for w in ("password", "passwd", "secret", "token")) + "|" + either("api") + "_?" + either("key")
    start = rf"""(?:{keys})["']?\x20*[:=]\x20*["']?"""
    head = start.replace("'", "''")
    return span_sql({"assign": rf"{start}[A-Za-z0-9+/_.=-]+", "access": "AKIA[A-Z0-9]+", "hex": "[0-9a-f]+"},
        {"assign": f"regexp_matches(x, '^{head}[A-Za-z0-9+/_.=-]{{8,}}$') AND length(regexp_extract(x, '^{head}([A-Za-z0-9+/_.=-]+)$', 1)) >= 8", "access": "length(x) >= 16", "hex": "length(x) >= 32"})
