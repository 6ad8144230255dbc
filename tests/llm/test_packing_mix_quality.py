from __future__ import annotations

import random
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from evograph.llm import best_fit_packing, quality_rules, source_mix
from tests.llm.texts import ODD, docs


def n_words(text):
    return len((text or "").replace("\x1c", "x").split())


@pytest.mark.parametrize("rows", [ODD, []])
def test_pieces_cover_all_words_in_fitting_bins(spark, rows):
    got = best_fit_packing.packed(docs(spark, rows, "bin_id"), group=4).collect()
    covered, want, bins = Counter(), Counter(), defaultdict(list)
    for r in got:
        covered[r.doc_id] += r.length
        if r.bin_id is not None:
            bins[r.bin_id].append(r)
    for i, text, _ in rows:
        want[i] += n_words(text)
    assert covered == want
    for b in bins.values():
        b.sort(key=lambda r: r.bin_offset)
        assert [r.bin_offset for r in b] == [sum(x.length for x in b[:i]) for i in range(len(b))]
        total = sum(r.length for r in b)
        assert {r.bin_capacity for r in b} == {min(c for c in best_fit_packing.CAPACITIES if c >= total)}


def plain_pack(lengths, capacities):
    """The same rule in the plainest way: every open bin is looked at for every piece."""
    bins, place, left = [], [], sum(lengths)
    for n in lengths:
        left -= n
        fits = [(size - held - n, i) for i, (size, held) in enumerate(bins) if size - held >= n and size > held]
        if fits:
            i = min(fits)[1]
        else:
            cost = {c: (c + best_fit_packing.OVERHEAD + best_fit_packing.SQUARE * c * c) / min(c, n + left) for c in capacities if c >= n}
            i = len(bins)
            bins.append([min(cost, key=lambda c: (cost[c], c)), 0])
        place.append((i, bins[i][1]))
        bins[i][1] += n
    return [(i, min(c for c in capacities if c >= bins[i][1]), at) for i, at in place]


def test_packing_equals_the_plain_rule():
    rng = random.Random(14)
    for _ in range(60):
        capacities = tuple(sorted(rng.sample([4, 8, 16, 32, 64, 100, 256], rng.randint(1, 4))))
        lengths = sorted((rng.randint(1, capacities[-1]) for _ in range(rng.randint(0, 120))), reverse=True)
        assert best_fit_packing.pack(lengths, capacities) == plain_pack(lengths, capacities)


def best_cost(lengths, capacities):
    """The least cost of any packing, by trying all."""
    best = float("inf")

    def put(k, bins):
        nonlocal best
        if k == len(lengths):
            best = min(best, sum(best_fit_packing.sequence_cost(min(c for c in capacities if c >= b)) for b in bins))
            return
        for i in {b: i for i, b in enumerate(bins)}.values():
            if bins[i] + lengths[k] <= capacities[-1]:
                put(k + 1, [*bins[:i], bins[i] + lengths[k], *bins[i + 1 :]])
        put(k + 1, [*bins, lengths[k]])

    put(0, [])
    return best


def test_packing_comes_near_the_best_of_all():
    rng, capacities = random.Random(15), (32, 64, 128)
    ratios = []
    for _ in range(60):
        lengths = sorted((rng.randint(1, 128) for _ in range(7)), reverse=True)
        packed = best_fit_packing.pack(lengths, capacities)
        cost = sum(best_fit_packing.sequence_cost(c) for c in {b: c for b, c, _ in packed}.values())
        ratios.append(cost / best_cost(lengths, capacities))
    assert min(ratios) >= 1 - 1e-9 and sum(ratios) / len(ratios) < 1.08 and max(ratios) < 1.4, (max(ratios), sum(ratios) / len(ratios))


@pytest.mark.parametrize("rows", [ODD, []])
def test_sequences_hold_every_word_once(spark, rows):
    out = best_fit_packing.sequences(docs(spark, rows, "w"), capacities=(16, 64, 256), group=50).collect()
    assert all(len(r.text.split()) == r.n_words <= r.bin_capacity for r in out)
    assert Counter(w for r in out for w in r.text.split()) == Counter(w for _, t, _ in rows for w in (t or "").split())
    assert len({r.bin_id for r in out}) == len(out)


def test_best_fit_fills_bins():
    rng = random.Random(4)
    lengths = sorted((min(4096, int(rng.lognormvariate(5, 1.2)) + 1) for _ in range(20_000)), reverse=True)
    size = {b: c for b, c, _ in best_fit_packing.pack(lengths)}
    assert sum(lengths) / sum(size.values()) > 0.97


def brute_taken(rows):
    """source: (size, target)."""
    size = defaultdict(int)
    for _, text, s in rows:
        size[s] += n_words(text)
    names = sorted(size, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    target, free, left = {}, set(names), 1.5 * sum(size.values())
    while free:
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if share[s] >= 2 * size[s]}
        if not over:
            target |= share
            break
        for s in over:
            target[s] = 2.0 * size[s]
            left -= target[s]
        free -= over
    return {s: (size[s], target[s]) for s in names}


def test_mix_reaches_targets(spark):
    rng = random.Random(5)
    rows = [(i, "w " * rng.randint(0, 40), rng.choice(["a", "a", "a", "b", "c", "d", None])) for i in range(3000)]
    want = brute_taken(rows)
    df = docs(spark, rows)
    got = source_mix.taken(df).join(df.select("doc_id", "source"), "doc_id").collect()
    assert len(got) == len(rows)
    taken = defaultdict(int)
    for r in got:
        assert (r.source_size, r.target) == pytest.approx(want[r.source]) and r.taken % max(1, r.size) == 0 and r.taken <= 2 * r.size
        taken[r.source] += r.taken
    assert all(abs(taken[s] - t) <= 40 for s, (_, t) in want.items())
    again = {(r.doc_id, r.taken) for r in source_mix.taken(df.repartition(7)).collect()}
    assert again == {(r.doc_id, r.taken) for r in got}
    copies = Counter(r.doc_id for r in source_mix.mixed(df).collect())
    assert all(copies[r.doc_id] == (r.taken // r.size if r.size else 1) for r in got)


def test_rows_of_one_id_are_told_apart(spark):
    rows = [(7, f"five words of one document {i % 9}"[: 28], "a") for i in range(500)] + [(i, "some five words stand here", f"s{i % 3}") for i in range(1000, 2500)]
    want, got = brute_taken(rows), defaultdict(int)
    for r in source_mix.mixed(docs(spark, rows)).collect():
        got[r.source] += n_words(r.text)
    assert all(abs(got[s] - t) <= 10 for s, (_, t) in want.items()), (got, want)


@pytest.mark.parametrize("text", ["x" * 2000, "six words of the usual length", "a b c d e f"])
def test_buckets_hold_small_parts_of_a_source(spark, text):
    """Whatever the weight of the documents, a bucket of the first level holds no more than its share, with room for chance."""
    keys = source_mix.keyed(docs(spark, [(i, text, "a") for i in range(40_000)]))
    most = keys.groupBy((F.col("bucket") / source_mix.BUCKETS).cast("int")).count().agg(F.max("count")).first()[0]
    assert most <= 1.4 * 40_000 / (source_mix.LEAST_WEIGHT * source_mix.BUCKETS)


@pytest.mark.parametrize("rows", [ODD, []])
def test_mix_of_odd_documents(spark, rows):
    df = docs(spark, rows, "_size_of")
    assert source_mix.taken(df).count() == len(rows)
    assert source_mix.mixed(df).columns == df.columns


def brute_repeats(words):
    at = defaultdict(list)
    for i in range(len(words) - 4):
        at[tuple(words[i : i + 5])].append(i)
    return len({i + k for v in at.values() if len(v) > 1 for i in v for k in range(5)})


def test_counts_equal_brute_force(spark):
    rng = random.Random(6)
    rows = [(i, "".join(rng.choice(["a ", "b ", "the\n", "#x ", "a b c d e ", "ü|", "!! ", "\n\n", "line one\n", "\t"]) for _ in range(rng.randint(0, 60))), None) for i in range(800)] + list(ODD)
    got = Counter(tuple(r) for r in quality_rules.judged(docs(spark, rows)).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed").collect())
    want = Counter()
    for i, text, _ in rows:
        text = text or ""
        w = text.split()
        lines = [x for x in text.split("\n") if x.split()]
        rep = brute_repeats(w)
        want[i, len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), rep, len(w) < 10 or 100 * rep > 20 * len(w)] += 1
    assert got == want


@pytest.mark.parametrize("name", ["_w", "w", "t", "row", "_lines", "h", "at", "stops", "_row", "stays"])
def test_measures_keep_columns_of_any_name(spark, name):
    df = docs(spark, [(1, "the old house of the town is on a hill and it was built with stone", "a"), (2, None, "a")], name)
    assert sorted((r.doc_id, r[name], r.n_words) for r in quality_rules.judged(df).collect()) == [(1, "mine", 16), (2, "mine", 0)]
    assert quality_rules.kept_documents(df).collect()[0][name] == "mine"


def test_rules_are_one_projection_and_keep_columns(spark):
    df = docs(spark, [(1, "the old house of the town is on a hill and it was built with stone", "a"), (2, "%%% ### *** %%% ### *** $$$ ||| <<< >>> &&& ###", "a"), (3, "short", "b")], "n_words")
    kept = quality_rules.kept_documents(df)
    assert kept.columns == df.columns and [(r.doc_id, r.n_words) for r in kept.collect()] == [(1, "mine")]
    plan = quality_rules.judged(df)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan
    with pytest.raises(Exception, match="no_such"):
        quality_rules.judged(df, (quality_rules.Rule("no_such", low=1),)).collect()
    assert quality_rules.kept_documents(docs(spark, [])).count() == 0
    own = quality_rules.judged(df, (quality_rules.Rule("n_words", low=0),)).where(~F.col("base_failed")).count()
    assert own == 2
