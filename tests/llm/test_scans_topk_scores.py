from __future__ import annotations

import hashlib
import math
import random
import re
import string
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from evograph.llm import backoff_scores, queries, secret_scan, top_inner_products
from tests.llm.texts import ODD, docs

ASSIGN = re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A)


def brute(text):
    t = text or ""
    out = [(m.start(), 0, m.end(), "assign") for m in ASSIGN.finditer(t) if len(m[2]) >= 8 and m[1].isascii()]
    out += [(m.start(), 1, m.end(), "access") for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 16]
    out += [(m.start(), 2, m.end(), "hex") for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 32]
    return ",".join(f"{k}:{s}:{e}" for s, _, e, k in sorted(out))


def test_base_secrets_equal_brute_force(spark):
    rng = random.Random(2)
    parts = ["token", "PassWord", "api_key", "apikey", "secret", "passwd", " ", ":", "=", '"', "'", "AKIA", "ABCDEF0123456789", "deadbeef" * 4, "abc", "ſecret", "toKen", "\n", "12345678", ".", "ü", "passw", "ord=abcdefgh"]
    rows = [(i, "".join(rng.choice(parts) for _ in range(rng.randint(0, 30))), None) for i in range(1500)] + [(-1, "a" * 200_000, None), (-2, "token=" * 20_000, None)]
    got = {r.doc_id: r for r in secret_scan.digests(docs(spark, rows)).collect()}
    for i, text, _ in rows:
        assert got[i].base_sha256 == hashlib.sha256(brute(text).encode()).hexdigest(), text[:200]


def test_battery_tells_random_from_words(spark):
    rng = random.Random(5)
    token = lambda n: "".join(rng.choice(string.ascii_letters + string.digits + "+/") for _ in range(n))
    words = ["internal", "community", "documentation", "page", "network", "thing", "nation", "other"]
    plain = [(i, " ".join(rng.choice(words) for _ in range(300)), None) for i in range(40)]
    secret = [(1000 + i, f"some words {token(64)} and more", None) for i in range(40)]
    names = [(2000 + i, "see " + "_".join(rng.choice(words) for _ in range(8)), None) for i in range(200)]
    found = secret_scan.digests(docs(spark, plain + secret + names)).where("spans LIKE '%random%'").collect()
    assert not [r for r in found if r.doc_id >= 2000 or r.doc_id < 1000] and len(found) >= 36
    assert secret_scan.battery("ab" * 20)[-1] < 1e-6 and secret_scan.infer("00ff") == "hex" and secret_scan.infer("MZXW6===") == "base32"


@pytest.mark.parametrize(("encoding", "alphabet"), [("hex_upper", "0123456789ABCDEF"), ("base36_upper", string.digits + string.ascii_uppercase)])
def test_upper_case_keys_are_found(spark, encoding, alphabet):
    rng = random.Random(6)
    token = lambda n: "".join(rng.choice(alphabet) for _ in range(n))
    for n in (20, 32, 40, 64):
        kept = [secret_scan.battery(token(n))[-1] > secret_scan.ALPHA for _ in range(300)]
        assert sum(kept) >= 290, (n, sum(kept))
    assert secret_scan.infer(token(64)) == encoding
    words = ["internal", "Community", "DOCUMENTATION", "page", "NETWORK", "thing", "nation", "2024"]
    plain = [(i, " ".join(rng.choice(words) for _ in range(300)), None) for i in range(40)]
    planted = [(1000 + i, f"some words {token(64)} and more", None) for i in range(40)]
    found = [r.doc_id for r in secret_scan.digests(docs(spark, plain + planted)).where("spans LIKE '%random%'").collect()]
    assert len(found) >= 36 and min(found) >= 1000


def given(sf):
    con = duckdb.connect()
    return con.sql(f"SELECT doc_id, text, NULL FROM '/root/testdata/{sf}/documents.parquet'").fetchall()


@pytest.mark.parametrize("lower", [False, True])
def test_planted_keys_of_each_encoding_are_found(spark, lower):
    """In the given texts, as they are and in small letters throughout, where no capital tells what capitals look like."""
    rng = random.Random(11)
    alphabets = {"base64": string.ascii_letters + string.digits + "+/", "base36": string.digits + string.ascii_lowercase, "base32": "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "hex_upper": "0123456789ABCDEF", "base36_upper": string.digits + string.ascii_uppercase}
    plain = [(i, t.lower() if lower and t else t, None) for i, t, _ in given("sf0.001")]
    planted = {}
    for name, alphabet in alphabets.items():
        for j in range(40):
            planted[10_000 + len(planted)] = (name, "".join(rng.choice(alphabet) for _ in range(rng.choice([32, 40, 52, 64]))))
    rows = plain + [(i, f"{plain[i % len(plain)][1] or ''} some words {key} and more", None) for i, (_, key) in planted.items()]
    got = {r.doc_id: r for r in secret_scan.digests(docs(spark, rows)).collect()}
    caught = Counter(name for i, (name, _) in planted.items() if "random" in got[i].spans)
    assert all(caught[name] >= 36 for name in alphabets), caught
    base = {r.doc_id: r for r in secret_scan.digests(docs(spark, plain)).collect()}
    assert not [i for i, r in base.items() if "random" in r.spans]
    # Digits alone are numbers.
    assert "random" not in secret_scan.digests(docs(spark, [*rows, (1, "call " + "".join(rng.choice(string.digits) for _ in range(40)), None)])).where("doc_id = 1").collect()[-1].spans


def test_control_equals_brute_force(spark):
    """The decision over all candidates of a table, worked out without Spark."""
    rng = random.Random(12)
    rows = [(i, t, None) for i, t, _ in given("sf0.001")]
    rows += [(9000 + i, "a " + "".join(rng.choice(rng.choice([string.ascii_lowercase, string.digits + "abcdef", string.ascii_letters + string.digits])) for _ in range(rng.randint(20, 70))) + " b", None) for i in range(300)]
    pairs = np.zeros((128, 128))
    for _, t, _ in rows:
        for a, b in zip(t or "", (t or "")[1:]):
            if ord(a) < 128 and ord(b) < 128:
                pairs[ord(a), ord(b)] += 1
    model, found = secret_scan.model(pairs), []
    for i, t, _ in rows:
        spans = secret_scan.base_spans(t or "")
        for m in re.finditer(r"[A-Za-z0-9+/_-]{20,}={0,2}", t or ""):
            if any(s < m.end() and m.start() < e for s, _, e, _ in spans):
                continue
            encoding, n, chi, _, _, lag, _, p = secret_scan.battery(m[0])
            if encoding == "decimal":
                continue
            a, b, c, usual, mean = model[encoding]
            k, share = secret_scan.SYMBOLS[encoding], min(1.0, secret_scan.changes(m[0].rstrip("=")) / (n - 1))
            z = (chi - a - n * b) / math.sqrt(n * c + 2 * (k - 1))
            logs = [-z * z / 2 - math.log(2) if z < 0 else 0.0, 0.0, -((lag - mean) ** 2) * n / 2]
            if share > usual:
                logs[1] = -(n - 1) * (share * math.log(share / usual) + ((1 - share) * math.log((1 - share) / (1 - usual)) if share < 1 else 0.0))
            log_p = min(0.0, *(x - math.log(w) for x, w in zip(logs, secret_scan.SHARES))) / math.log(10)
            found.append((min(8, int(math.log2(n / 20) * 2)), min(1200, math.floor(-log_p * 20)), p, i, m.start()))
    want = set()
    for cls in {f[0] for f in found}:
        mine = sorted((f for f in found if f[0] == cls), key=lambda f: -f[1])
        good = [f[1] for r, f in enumerate(mine, 1) if 10 ** (-f[1] / 20) <= sum(g[1] >= f[1] for g in mine) / len(mine) * secret_scan.FDR]
        want |= {(i, at) for _, step, p, i, at in mine if good and step >= min(good) and p > secret_scan.ALPHA}
    got = {(r.doc_id, int(x.split(":")[1])) for r in secret_scan.digests(docs(spark, rows)).collect() for x in r.spans.split(",") if x.startswith("random")}
    assert got == want and len(want) > 50


@pytest.mark.parametrize("rows", [ODD, []])
def test_scan_of_odd_documents(spark, rows):
    assert secret_scan.digests(docs(spark, rows, "spans")).count() == len(rows)


@pytest.mark.parametrize(("n", "big"), [(300, 1.0), (60, 1e12)])
def test_top_products_equal_brute_force(spark, n, big, monkeypatch):
    monkeypatch.setattr(top_inner_products, "BLOCK", 37)
    rng = random.Random(7)
    rows = [(i, [rng.gauss(0, 1) * big for _ in range(20)]) for i in range(n)]
    rows += [(n + i, rows[3][1]) for i in range(30)] + [(5, rows[5][1])]
    bad = [(9001, None), (9002, [1.0, None]), (9003, [float("nan")] * 20), (9004, [float("inf")] * 20), (None, rows[0][1]), (9005, [0.5] * 3), (9020, [])]
    df = spark.createDataFrame(rows + bad, "vec_id long, embedding array<double>").withColumn("norm2", F.lit("mine"))
    got = {}
    for r in top_inner_products.top(df, F.col("vec_id") % 20 == 0, k=7, groups=3).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    whole = [(i, [math.floor(64 * x) for x in v]) for i, v in [*rows, bad[4], bad[5], bad[6]]]
    for q, v in whole:
        if q is not None and q % 20 == 0:
            scores = sorted((-max(-(2**63), min(2**63 - 1, sum(a * b for a, b in zip(v, w)))), i if i is not None else 2**63 - 1) for i, w in whole if i != q)[:7]
            assert sorted(got[q]) == [(k + 1, i if i < 2**63 - 1 else None, -s) for k, (s, i) in enumerate(scores)]
    assert top_inner_products.top(df.limit(0), F.col("vec_id") % 20 == 0).count() == 0


def brute_scores(rows, order):
    split = [(i, (t or "").encode().lower().split()) for i, t, _ in rows]
    count, total = Counter(), 0
    for _, w in split:
        total += len(w)
        count.update(tuple(w[k : k + n]) for n in range(1, order + 1) for k in range(len(w) - n + 1))

    def one(w, k):
        factor = 1.0
        for n in range(min(order, k + 1), 0, -1):
            c = count[tuple(w[k - n + 1 : k + 1])]
            if n == 1:
                return factor * c / total
            if c >= backoff_scores.LEAST:
                return factor * c / count[tuple(w[k - n + 1 : k])]
            factor *= backoff_scores.ALPHA

    return [(i, len(w), sum(math.log(one(w, k)) for k in range(len(w)))) for i, w in split]


@pytest.mark.parametrize("order", [1, 2, 3])
def test_scores_equal_brute_force(spark, order):
    rng = random.Random(8)
    rows = [(i, " ".join(rng.choice(["a", "B", "b", "cc", "é", "dd"]) for _ in range(rng.randint(0, 50))), None) for i in range(200)] + list(ODD)
    got = sorted(((r.doc_id or -1, r.n_words, r.score) for r in backoff_scores.scores(docs(spark, rows, "score"), order=order, batch=5000).collect()))
    want = sorted((i or -1, n, s) for i, n, s in brute_scores(rows, order))
    assert [x[:2] for x in got] == [x[:2] for x in want] and [x[2] for x in got] == pytest.approx([x[2] for x in want])
    assert backoff_scores.scores(docs(spark, [])).count() == 0


def test_the_query_scores_trigrams(spark):
    sf = "/root/testdata/sf0.001"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    rows = con.sql("SELECT doc_id, text, NULL FROM documents").fetchall()
    want = {i: (n, s) for i, n, s in brute_scores(rows, 3)}
    sql = {r[0]: r[1:] for r in con.sql(queries.ORACLES["op6_backoff_scores"]).fetchall()}
    got = {r.doc_id: r for r in queries.op6_backoff_scores(spark, sf).collect()}
    assert got.keys() == want.keys() == sql.keys()
    for i, (n, s) in want.items():
        assert (got[i].n_words, got[i].score) == (n, pytest.approx(s, abs=1e-3))
        assert sql[i][:2] == (n, pytest.approx(s, abs=1e-3))
    # The SQL for bigrams still holds for what it states.
    two = {r[0]: r[2] for r in con.sql(backoff_scores.oracle()).fetchall()}
    assert {r.doc_id: round(r.score, 3) for r in backoff_scores.scores(docs(spark, rows, "score"), order=2).collect()} == pytest.approx({i: s for i, s in two.items()}, abs=2e-3)
