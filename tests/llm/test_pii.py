from __future__ import annotations

import hashlib
import random
import re

import pytest

from evograph.llm import pii
from tests.llm.texts import ODD, docs

RX = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
PARTS = ["a", "b.", ".", "@", "1", "2", "44", "+", " ", "-", "(", ")", ".com", "_", "%", "\x01", "ü", "😀", "192.168.1.1", "4111 1111 1111 1111", "+1 (555) 123-4567", "x@y.z", "\n", ".5", "@@"]


def luhn(d):
    return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def brute(text):
    def holds(k, m):
        d = re.sub("[^0-9]", "", m)
        return {"email": True, "ip": k == "ip" and all(int(x) <= 255 for x in m.split(".")), "card": 14 <= len(d) <= 19 and luhn(d), "phone": 10 <= len(d) <= 15}[k]

    return sorted((m.start(), i, m.end(), k) for i, k in enumerate(RX) for m in re.finditer(RX[k], text or "") if holds(k, m.group()))


def test_base_spans_equal_brute_force(spark):
    rng = random.Random(1)
    rows = [(i, "".join(rng.choice(PARTS) for _ in range(rng.randint(0, 60))), None) for i in range(1500)]
    rows += [(-1, "1 " * 20_000, None), (-2, "a@b" + ".c" * 20_000, None), (-3, "1." * 20_000, None), (-4, "+1" + " 2" * 20_000, None), (-5, "a" * 100_000, None), (-6, "4111 1111 1111 1111 " * 500, None)]
    got = {r.doc_id: r for r in pii.digests(docs(spark, rows)).collect()}
    for i, text, _ in rows:
        want = brute(text)
        joined = ",".join(f"{k}:{s}:{e}" for s, _, e, k in want)
        assert got[i].base_sha256 == hashlib.sha256(joined.encode()).hexdigest(), text[:200]
        assert {x for x in joined.split(",") if x} <= set(got[i].spans.split(","))


def test_added_spans_and_masks(spark):
    text = "Dr. Anna Schmidt, ssn 123-45-6789; IBAN DE89370400440532013000, mail a@b.com"
    assert pii.digests(docs(spark, [(1, text, None)])).first().spans == "person:0:16,idnum:22:33,iban:40:62,email:69:76"
    masked = pii.masked(docs(spark, [(1, text, "s"), (2, "plain text", "s"), (3, None, "s")], "spans")).orderBy("doc_id").collect()
    assert [r.text for r in masked] == ["<PERSON>, ssn <IDNUM>; IBAN <IBAN>, mail <EMAIL>", "plain text", None]
    assert masked[0].asDict().keys() == {"doc_id", "text", "source", "spans"} and masked[0].spans == "mine"


def test_em_prefers_reliable_labelers():
    # The first labeler agrees with the third; the second votes at random.
    cells = [("idnum", 1, 1, 1, 1, 0, 0, 400), ("idnum", 1, 1, -1, 1, 0, 0, 400), ("idnum", 1, -1, 1, -1, 0, 0, 400), ("idnum", 1, -1, -1, -1, 0, 0, 400)]
    post = pii.estimate(cells)
    assert min(post[:2]) > 0.9 and max(post[2:]) < 0.1
    assert pii.estimate([]) == [] and len(pii.train([], [])) == 2 + len(pii.KINDS) + 2 * len(pii.LABELERS)


@pytest.mark.parametrize("rows", [ODD, []])
def test_odd_documents(spark, rows):
    got = pii.digests(docs(spark, rows, "cands")).collect()
    assert len(got) == len(rows)
    assert all(r.n_email == 0 for r in got if r.doc_id in (None, 1, 2, 3))
    assert [r.spans for r in got if r.doc_id == 8] == (["email:21:27,ip:32:39"] if rows else [])


def test_many_matches_take_time_in_proportion(spark):
    """A text of 30,000 matches: positions and masks stay right, and work doesn't grow with the square."""
    from time import perf_counter

    def rows(n):
        return [(1, "1.2.3.4 " * n, "s"), (2, "123-45-6789 a@b.co " * n, "s"), (3, ("é" * 700 + " 9.8.7.6, ") * (n // 100), "s")]

    def timed(n):
        began = perf_counter()
        got = {r.doc_id: r for r in pii.digests(docs(spark, rows(n))).collect()}
        texts = {r.doc_id: r.text for r in pii.masked(docs(spark, rows(n))).collect()}
        return perf_counter() - began, got, texts

    timed(100)
    few, _, _ = timed(6_000)
    many, got, texts = timed(30_000)
    assert got[1].n_ip == 30_000 and got[1].spans.endswith(f"ip:{8 * 29_999}:{8 * 29_999 + 7}")
    assert got[2].n_email == 30_000 and got[2].base_sha256 == hashlib.sha256(",".join(f"email:{19 * i + 12}:{19 * i + 18}" for i in range(30_000)).encode()).hexdigest()
    assert texts[1] == "<IP> " * 30_000 and texts[3] == ("é" * 700 + " <IP>, ") * 300
    assert many < 10 * few + 2, (few, many)


def test_overlapping_spans_become_one(spark):
    texts = {1: "x +1 4111 1111 1111 1111 y", 2: "+49.10.20.30.40 and 1.1.1.1", 3: "4111111111111111@a.bc"}
    got = {r.doc_id: r.text for r in pii.masked(docs(spark, [(i, t, None) for i, t in texts.items()])).collect()}
    for i, t in texts.items():
        spans, at, out = brute(t), 0, ""
        for s, _, e, k in spans:
            if s >= at:
                out += t[at:s] + f"<{k.upper()}>"
            at = max(at, e)
        assert got[i] == out + t[at:], t


@pytest.mark.parametrize("name", ["_t", "t", "row", "cands", "spans", "_row", "_m_email", "cut", "upto"])
def test_columns_with_clashing_names_pass(spark, name):
    df = docs(spark, [(1, "mail a@b.co", "s"), (2, None, "s")], name)
    assert sorted((r.doc_id, r.text, r[name]) for r in pii.masked(df).collect()) == [(1, "mail <EMAIL>", "mine"), (2, None, "mine")]
    assert pii.digests(df).count() == 2


def test_added_spans_equal_those_of_the_expressions(spark):
    """Beyond the base: every candidate that a plain search finds apart from base spans is judged, and the judge's verdict follows the votes."""
    rng = random.Random(3)
    more = {"idnum": "ssn 123-45-{:04d}", "iban": "iban DE89370400440532013000 {}", "person": "dear Mr. Anna Schmidt {}", "spoken": "write joe{} [at] site [dot] com"}
    rows = [(i, f"word {rng.choice(list(more.values())).format(1000 + i)} word", None) for i in range(200)] + [(1000 + i, f"order 900-{i % 90 + 10}-0000 part number", None) for i in range(100)]
    got = {r.doc_id: r for r in pii.digests(docs(spark, rows)).collect()}
    kinds = {"idnum": r"(?<![0-9A-Za-z.+-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])", "iban": "DE89370400440532013000", "person": "Mr[.] Anna [A-Z][a-z]+", "spoken": r"joe[0-9]+ \[at\] site \[dot\] com"}
    for i, text, _ in rows[:200]:
        want = [f"{k}:{m.start()}:{m.end()}" for k, rx in kinds.items() for m in re.finditer(rx, text)]
        assert got[i].spans.split(",") == want and got[i].n_added == 1 and 0 <= got[i].least_score <= 1
    assert sum(got[1000 + i].n_added for i in range(100)) == 0
