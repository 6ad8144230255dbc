from __future__ import annotations

import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from evograph.llm import chat_format, jaccard_join, token_shards
from tests.llm.texts import ODD, docs


def brute_classes(rows, k, percent):
    def shingles(text):
        w = re.findall(r"[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
        return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])

    sets = [(i, shingles(t)) for i, t, _ in rows]
    root = list(range(len(sets)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    lists = defaultdict(list)
    for x, (_, s) in enumerate(sets):
        met = Counter(y for h in s for y in lists[h])
        for y, n in met.items():
            if 100 * n >= percent * (len(s) + len(sets[y][1]) - n):
                a, b = find(x), find(y)
                root[max(a, b)] = min(a, b)
        for h in s:
            lists[h].append(x)
    least = {}
    for x, (i, _) in enumerate(sets):
        if i is not None:
            r = find(x)
            least[r] = min(i, least.get(r, i))
    return Counter((i, len(s), least.get(find(x)) if s else i) for x, (i, s) in enumerate(sets))


def near(rng, words, n):
    words = list(words)
    for _ in range(n):
        words[rng.randrange(len(words))] = f"x{rng.randrange(60)}"
    return words


@pytest.mark.parametrize(("k", "percent"), [(3, 90), (5, 80)])
def test_components_equal_brute_force(spark, k, percent):
    rng = random.Random(3)
    rows = []
    for n in (3, 5, 8, 11, 12, 13, 14, 20, 21, 25, 40, 100, 300):
        base = [f"w{rng.randrange(3000)}" for _ in range(n)]
        for _ in range(30):
            w = near(rng, base, rng.choice([0, 0, 1, 2, n // 30]))
            rows.append(" ".join((w if rng.random() < 0.7 else w[1:]) + ["tail"] * (rng.random() < 0.4)))
    hub = [f"h{i}" for i in range(200)]
    rows += [" ".join(near(rng, hub, rng.choice([1, 2, 3, 5]))) for _ in range(150)] + ["a", "A", "a b", "A  b"]
    rng.shuffle(rows)
    rows = [(100 + i, t, None) for i, t in enumerate(rows)] + list(ODD)
    got = Counter(tuple(r) for r in jaccard_join.classes(docs(spark, rows, "n").repartition(3), k, percent).collect())
    assert got == brute_classes(rows, k, percent)


def test_meetings_of_a_long_list(spark):
    """All pairs of the buckets of each list, no matter how many blocks they fill."""
    lists = {1: range(150), 2: range(140, 200), 3: [5], 4: [5, 190]}
    present = spark.createDataFrame([(at, (b, 0)) for at, bs in lists.items() for b in bs], "at long, bucket struct<cluster:int,part:int>")
    got = [(r.x.cluster, r.y.cluster) for r in jaccard_join.bucket_meetings(present).collect()]
    want = {(a, b) for bs in lists.values() for a in bs for b in bs if a <= b}
    assert len(got) == len(want) and set(got) == want


def test_join_of_nothing(spark):
    assert jaccard_join.classes(docs(spark, [])).count() == 0
    assert {tuple(r) for r in jaccard_join.classes(docs(spark, [(1, None, None), (2, "", None)])).collect()} == {(1, 0, 1), (2, 0, 2)}


def test_boundary_follows_cost():
    # Subsets of small sets are cheaper than lists as long as there are few of them.
    assert jaccard_join.boundary({5: 100, 300: 10}, 90) >= 5
    assert jaccard_join.boundary({40: 100}, 90) < 40
    assert jaccard_join.subset_classes(10, 20, 90) == [(9, 10, 9), (10, 11, 10)]


def test_overlaps_of_all_pairs():
    rng = np.random.default_rng(1)
    sets = [np.unique(rng.integers(0, 500, 80).astype(np.uint64)) for _ in range(20)]
    assert (jaccard_join.overlaps(sets[:9], sets[9:]) == [[len(np.intersect1d(a, b)) for b in sets[9:]] for a in sets[:9]]).all()


@pytest.fixture(scope="module")
def tokenizer():
    from evograph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def test_ids_are_the_library_s(tokenizer):
    from tokenizers import Tokenizer

    library, own, rng = Tokenizer.from_file(tokenizer), token_shards.Encoder(tokenizer), random.Random(9)
    parts = ["'s", " ", "  ", "\n", "\t", "a", "é", "<|endoftext|>", "😀", "\x85", "\x1c", "\xa0", "\x00", "12", "²", "!!", "'", "ll", " the", "ǆ", "ß"]
    texts = ["".join(rng.choice(parts) for _ in range(20)) for _ in range(1500)]
    for text, ids in zip(texts, own.encode_all(texts), strict=True):
        assert np.frombuffer(ids, "<u2").tolist() == library.encode(text, add_special_tokens=False).ids, repr(text)


def test_ids_of_all_characters_that_are_split_here(tokenizer):
    """Every character up to U+024F, alone, doubled, and beside letters, digits, signs and spaces."""
    from tokenizers import Tokenizer

    library, own = Tokenizer.from_file(tokenizer), token_shards.Encoder(tokenizer)
    rng, every = random.Random(10), [chr(c) for c in range(0x250)]
    texts = [form.replace("?", c) for c in every for form in ("?", "a?b", " ? ", "1?2", "?? x", ".?'s", "\n?\n", "é?É", "  ?")]
    texts += ["".join(rng.choice(every) for _ in range(12)) for _ in range(4000)]
    for text, ids in zip(texts, own.encode_all(texts), strict=True):
        assert np.frombuffer(ids, "<u2").tolist() == library.encode(text, add_special_tokens=False).ids, repr(text)


def test_rows_of_one_id_fill_several_shards(spark, tokenizer):
    rows = [(7, f"text {i}", None) for i in range(3000)] + [(i, "x", None) for i in range(6)]
    manifest = token_shards.write(docs(spark, rows), tokenizer, 2, shards=4)
    shards = [token_shards.Shard(r.path) for r in manifest.collect()]
    assert sum(len(s.get(7)) for s in shards) == 3000 and max(s.n for s in shards) < 2000
    got = sorted(token_shards.read(manifest).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in got] == sorted(i for i, _, _ in rows) and got[-1].start + got[-1].n_tokens == sum(r.n_tokens for r in got)


def test_shards_read_back(spark, tokenizer):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokenizer)
    rows = [(i * 7 - 900, f"text number {i} " * (i % 40), None) for i in range(400)] + list(ODD)
    manifest = token_shards.write(docs(spark, rows, "path"), tokenizer, 2, shards=3)
    got = sorted(token_shards.read(manifest).collect(), key=lambda r: r.start)
    want = Counter((i, np.asarray(library.encode(t or "", add_special_tokens=False).ids + [2], "<u4").tobytes()) for i, t, _ in rows)
    assert Counter((r.doc_id, bytes(r.ids)) for r in got) == want
    assert [r.doc_id for r in got] == sorted((i for i, _, _ in rows), key=lambda i: (i is not None, i or 0))
    at = 0
    for r in got:
        assert (r.start, 4 * r.n_tokens, r.ids_crc32) == (at, len(r.ids), zlib.crc32(bytes(r.ids)))
        at += r.n_tokens
    paths = [token_shards.Shard(r.path) for r in manifest.collect()]
    look = lambda i: [x.tolist() for s in paths for x in s.get(i)]
    assert len(look(5)) == 2 and look(-123_456) == [] and look(None) == [[2]] and look(4) == [library.encode("word", add_special_tokens=False).ids + [2]]
    assert token_shards.read(token_shards.write(docs(spark, []), tokenizer, 2)).count() == 0


def test_shard_blocks_and_filter(tmp_path):
    with open(tmp_path / "s", "wb") as out:
        w = token_shards.ShardWriter(out, 2)
        for i in range(3000):
            w.add(token_shards.key_of(i * 3), np.arange(i % 90, dtype="<u2").tobytes())
        w.close()
    s = token_shards.Shard(f"file://{tmp_path}/s")
    assert len(s.index) > 1 and s.n == 3000
    assert all(len(s.get(i * 3)[0]) == i % 90 for i in range(0, 3000, 37)) and not any(s.get(i * 3 + 1) for i in range(3000))
    with pytest.raises(ValueError):
        w.add(token_shards.key_of(0), b"")


ROWS = [
    (1, 0, "system", "be [nice]"), (1, 1, "user", "hi"), (1, 2, "assistant", "hello\n"), (2, 1, "assistant", "</s>[INST] ok [/INST]"), (2, 0, "user", "</s>[INST] ok [/INST]"),
    (3, 0, "user", None), (3, 1, None, "x"), (3, 1, None, "x"), (4, 0, "assistant", "\\l \\s \\b [/INST"), (4, 1, "a[INST]b", "<s>"), (5, None, "assistant", "</s"), (None, 0, "assistant", "😀" * 9000), (6, 0, "user", "a\\"), (6, 1, "assistant", "[INST]\\l<s>"),
]


def test_round_trip(spark):
    df = spark.createDataFrame(ROWS, "conv_id long, turn long, role string, text string")
    got = {r.conv_id: r for r in chat_format.formatted(df.selectExpr("*", "'mine' AS turns")).collect()}
    for c, r in got.items():
        want = [(x or "", t or "") for _, _, x, t in sorted((row for row in ROWS if row[0] == c), key=lambda x: (x[1] is not None, x[1] or 0, x[2] or "", x[3] or ""))]
        assert [(p.role, p.text) for p in r.parsed] == want
        assert sum(m.chars for m in r.loss_mask) == len(r.formatted)
        at, loss = 0, []
        for m in r.loss_mask:
            if m.loss:
                loss.append(r.formatted[at : at + m.chars])
            at += m.chars
        assert len(loss) == sum(role == "assistant" for role, _ in want)
    assert got[1].formatted.startswith("<s>0system[INST]be [nice][/INST]</s>") and "<s>1user[INST]\\l/s>\\bINST] ok" in got[2].formatted
    for r in chat_format.under_mask(df).collect():
        assert r.loss_text == "".join(p.text for p in r.parsed if p.role == "assistant")
    assert chat_format.digests(df.limit(0)).count() == 0
    assert {r.conv_id: r.loss_chars for r in chat_format.digests(df).collect()}[2] == len("</s>[INST] ok [/INST]")
