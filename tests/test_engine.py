"""The engine against worked examples, brute force and its own laws."""

import itertools
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from oblink.functions import grams
from oblink.functions.hashing import MODULUS, is_prime, permutation, phash_int, primes
from oblink.operators import baselines, binjoin, compare, families, scan, smoothing
from oblink.plans import linkage, measures, planner, views
from oblink.plans.params import SMALL, LinkParams, suggest_bins
from oblink.queries.core import EXAMPLE
from oblink.sources.tables import snapshots

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def python_bin(text, p, r):
    hashes = {phash_int(text[i : i + p.n_gram]) for i in range(max(1, len(text) - p.n_gram + 1))}
    rho = sum(min((a * h + b) % MODULUS for h in hashes) for k in range(p.t) for a, b in [permutation(4 * r + k, p.seed)])
    p1, p2 = primes(r, p.seed)
    return rho % p1 * p2 % p1 % p.l


# ---- preparation


@pytest.mark.parametrize("text,want", [("abcab", ["ab", "bc", "ca"]), ("a", ["a"]), ("", [""]), ("aaa", ["aa"]), ("é🙂é", ["é🙂", "🙂é"])])
def test_ngrams(spark, text, want):
    assert spark.createDataFrame([(text,)], "x string").select(grams.ngrams(F.col("x"), 2)).first()[0] == want


def test_null_text_is_empty(spark):
    assert spark.createDataFrame([(None,)], "x string").select(grams.ngrams(F.col("x"), 2), grams.shingles(F.col("x"), 3)).first() == ([""], [""])


def test_permutations_are_bijections_and_primes_prime():
    a, b = permutation(3, "s")
    assert 0 < a < MODULUS
    assert len({(a * x + b) % 101 for x in range(101)}) == 101
    assert all(is_prime(q) and q < 2**31 for r in range(8) for q in primes(r, "s"))
    assert [n for n in range(60) if is_prime(n)] == [n for n in range(2, 60) if all(n % k for k in range(2, n))]


def test_both_blocking_modes_equal_brute_force(spark):
    texts = ["alice 12", "alice 13", "", "a", "aa", "größe", "🙂🙂🙂", "x" * 500, None]
    df = spark.createDataFrame(list(enumerate(texts)), "rid long, rec string")
    p = LinkParams(t=3, d=4, l=97)
    want = sorted((i, r, python_bin(t or "", p, r)) for i, t in enumerate(texts) for r in range(4))
    assert rows(families.block(df, p)) == want == rows(families.block(df, p, mode="sql"))


def test_stored_signatures_serve_every_point(spark):
    a, _ = snapshots(spark, SF, "customer")
    sig = a.select("rid", grams.signatures(F.col("rec"), 2, 4, 6, "s").alias("sig"))
    for t, d, l in ((1, 6, 64), (2, 3, 256), (4, 2, 31)):
        p = LinkParams(t=t, d=d, l=l)
        got = sig.select("rid", F.posexplode(grams.bins_of_signature(F.col("sig"), t, d, l, "s", 4)))
        assert rows(got) == rows(families.block(a, p))


# ---- smoothing

SIZES = {"uniform": [4] * 8, "hot": [32] + [0] * 7, "two": [5, 3], "one": [1, 0], "none": [0, 0], "sparse": [3] + [0] * 15, "multiple": [8, 4, 4, 0]}


@pytest.mark.parametrize("name", SIZES)
@pytest.mark.parametrize("rule", ["n_over_l", "n_over_2l"])
def test_smoothing_invariants(spark, name, rule):
    sizes = SIZES[name]
    l, n = len(sizes), sum(sizes)
    binned = spark.createDataFrame([(i, 0, b) for i, b in enumerate(b for b, c in enumerate(sizes) for _ in range(c))], "rid long, dup int, bin int")
    p = LinkParams(t=1, d=1, l=l, sigma_rule=rule)
    sigma = smoothing.capacity(n, l, rule)
    bins = smoothing.bins_of(binned, n, p, 0)
    got = bins.collect()
    assert len(got) == smoothing.bin_count(l, rule) and sorted(r["sbin"] for r in got) == list(range(len(got)))
    assert all(r["real_cnt"] + r["pad_cnt"] == sigma for r in got)
    assert sum(r["real_cnt"] for r in got) == n
    for b, c in enumerate(sizes):
        assert sum(r["real_cnt"] for r in got if r["tag"] == b) == c
    slots = smoothing.slots_of(binned, bins, sigma, "s", "two_level")
    assert rows(slots) == rows(smoothing.slots_of(binned, bins, sigma, "s"))
    assert slots.count() == n == slots.select("rid").distinct().count()
    every = smoothing.pad(slots, bins, sigma)
    assert every.count() == len(got) * sigma and every.where("is_pad").count() == len(got) * sigma - n
    assert every.groupBy("sbin").agg(F.countDistinct("slot").alias("k")).where(F.col("k") != sigma).count() == 0


def test_small_capacity_needs_more_bins(spark):
    binned = spark.createDataFrame([(i, 0, int(i >= 5)) for i in range(8)], "rid long, dup int, bin int")
    chunks = smoothing.assign(families.bin_sizes(binned), 2)
    assert chunks.count() == 5
    with pytest.raises(ValueError):
        smoothing.complete(chunks, 1, 4, 2, 0)


def test_pad_tags_are_private_unless_shared(spark):
    chunks = spark.createDataFrame([], "dup int, sbin int, tag long, chunk int, real_cnt int")
    tags = [[r["tag"] for r in smoothing.complete(chunks, 1, 6, 1, k).collect()] for k in (0, 1)]
    assert not set(tags[0]) & set(tags[1]) and all(t < 0 for t in tags[0] + tags[1])
    shared = [sorted(r["tag"] for r in smoothing.complete(chunks, 1, 6, 1, k, "shared").collect()) for k in (0, 1)]
    assert shared[0] == shared[1]


def test_parameters_are_checked():
    for bad in ({"t": 0}, {"t": 9}, {"d": 0}, {"sigma_rule": "x"}, {"join": "x"}, {"scan": "x"}):
        with pytest.raises(ValueError):
            LinkParams(**bad)
    assert suggest_bins(10_000) == 1000 and suggest_bins(0) == 1


# ---- scans


def test_scan_laws_on_all_short_sequences():
    for n in range(1, 7):
        for seq in itertools.combinations_with_replacement(list(itertools.product((1, 2, 3), (1, 2))), n):
            assert scan.serial(list(seq)) == scan.merged_blocks(list(seq))
    leaves = [scan.leaf(*x) for x in itertools.product((1, 2, 3), (1, 2))]
    for a, b, c in itertools.combinations_with_replacement(leaves, 3):
        assert scan.merge(scan.merge(a, b), c) == scan.merge(a, scan.merge(b, c))


@pytest.mark.parametrize("seed", [0, 1])
def test_distributed_scans_equal_the_window(spark, seed):
    rng = random.Random(seed)
    data = [(rng.randrange(2), rng.choice([-5, 1, 1, 1, 2, 3, 9]), rng.randrange(1, 3), i) for i in range(300)]
    df = spark.createDataFrame(data, "dup int, tag long, tid int, sbin int")
    want = rows(scan.window(df, ["dup", "tag"], ["tid", "sbin"]).select("dup", "tag", "tid", "sbin", "a1", "a2"))
    assert rows(scan.block_merge(df, ["dup", "tag"], binjoin.ORDER).select("dup", "tag", "tid", "sbin", "a1", "a2")) == want
    assert rows(scan.two_level(df, ["dup", "tag"], binjoin.ORDER)) == want


# ---- bin join


@pytest.mark.parametrize("case", ["many", "none", "one", "empty"])
@pytest.mark.parametrize("expansion", ["fill", "explode"])
def test_oblivious_join_equals_plain(spark, case, expansion):
    rng = random.Random(5)
    left, right = {"many": ([rng.randrange(6) for _ in range(20)], [rng.randrange(6) for _ in range(15)]), "none": ([1, 2], [3]), "one": ([1], [1]), "empty": ([], [1])}[case]
    a, b = (spark.createDataFrame([(0, t, i) for i, t in enumerate(x)], "dup int, tag long, sbin int") for x in (left, right))
    for how in ("window", "agg", "two_level", "block_merge") if case == "many" else ("window",):
        assert rows(binjoin.oblivious_join(a, b, how, expansion=expansion)) == rows(binjoin.fast_join(a, b).select("dup", "tag", "sbin_a", "sbin_b"))


@settings(max_examples=200, deadline=None)
@given(st.sets(st.integers(0, 39), min_size=1, max_size=20))
def test_hops_reach_targets_without_collision(targets):
    order, pos = sorted(targets), list(range(len(targets)))
    for k in reversed(range((40 - 1).bit_length())):
        pos = [p + (1 << k) if t - p >= (1 << k) else p for p, t in zip(pos, order, strict=True)]
        assert len(set(pos)) == len(pos)
    assert pos == order


# ---- whole linkages


def test_worked_example(spark):
    a, b = (spark.createDataFrame(EXAMPLE[c], "sbin int, tag int, rec string").withColumn("dup", F.lit(0)) for c in "ab")
    pairs = binjoin.fast_join(a, b)
    assert pairs.count() == 5
    found = [(r["x"], r["y"]) for r in pairs.join(a.select(F.col("sbin").alias("sbin_a"), F.col("rec").alias("x")), "sbin_a").join(b.select(F.col("sbin").alias("sbin_b"), F.col("rec").alias("y")), "sbin_b").where(F.levenshtein(F.lower("x"), F.lower("y")) < 3).collect()]
    assert found == [("Airplane", "Aeroplane")]  # edit distance 2; all others are farther apart
    assert measures.cost(a.withColumn("real_cnt", F.col("rec").isNotNull().cast("int")), b.withColumn("real_cnt", F.col("rec").isNotNull().cast("int")), 1, 1).first()["c"] == 5


def test_smoothing_never_changes_matches(spark):
    a, b = snapshots(spark, SF, "customer")
    p = SMALL.but(d=4, l=32)
    want = rows(linkage.link_plain(a, b, p, compare.edit(3)))
    assert set(want) <= set(rows(baselines.all_pairs(a, b, compare.edit(3))))
    for q in (p, p.but(sigma_rule="n_over_2l"), p.but(sigma_rule=7), p.but(pad_tags="shared"), p.but(dup_mode="loop"), p.but(join="oblivious", d=4)):
        assert rows(linkage.link(a, b, q, compare.edit(3)).matches) == want


def test_swapping_parties_transposes(spark):
    a, b = snapshots(spark, SF, "customer")
    p = SMALL.but(d=2, l=32)
    x, y = linkage.link(a, b, p, compare.exact()), linkage.link(b, a, p, compare.exact())
    assert rows(x.matches) == sorted((j, i) for i, j in rows(y.matches))
    assert x.cost.first()["c"] == y.cost.first()["c"]


def test_cost_equals_materialised_pairs(spark):
    a, b = snapshots(spark, SF, "customer")
    r = linkage.link(a, b, SMALL.but(d=2, l=32), compare.exact())
    assert r.cost.first()["c"] == r.bin_pairs.count() * r.sigma_a * r.sigma_b


def test_directions_of_the_sweeps(spark):
    from oblink.queries.measured import sweep

    got = sweep(spark, SF, "customer", [SMALL.but(t=t, l=64) for t in (1, 2, 4)] + [SMALL.but(d=d, l=64) for d in (2, 8)] + [SMALL.but(l=l) for l in (32, 256)]).collect()
    t1, t2, t4, d2, d8, l32, l256 = got
    assert t1["c"] > t2["c"] > t4["c"] and t1["recall"] >= t2["recall"] >= t4["recall"]
    assert d2["c"] < d8["c"] and d2["recall"] <= d8["recall"]
    assert l32["c"] > l256["c"] and l32["recall"] >= l256["recall"]


def test_view_depends_on_sizes_only(spark):
    a, b = snapshots(spark, SF, "customer")
    n = min(a.count(), b.count())
    p = SMALL.but(d=2, l=16)
    shapes = [rows(views.shape(smoothing.bins_of(families.block(x.limit(n), p), n, p, 0))) for x in (a, b)]
    assert shapes[0] == shapes[1]
    r = linkage.link(a, b, p, compare.exact())
    real = rows(views.real(r.bins_b, r.sigma_a, r.sigma_b, r.bin_pairs, r.matches.count()))
    assert real == rows(views.simulate(spark, a.count(), b.count(), r.matches.count(), r.cost.first()["c"], p))


def test_noise_is_bounded_and_private(spark):
    assert views.dp_ratio(1.6, 1e-5, 4, 100) <= 1.6 / 8 + 1e-9
    sizes = spark.createDataFrame([(0, 1, 5)], "dup int, bin int, cnt long")
    got = baselines.dp_padding(sizes, 2, 8, 1.6, 1e-5, "s", 0).collect()
    assert len(got) == 16 and all(r["padded"] >= r["cnt"] for r in got)


def test_time_model_and_rounds():
    assert round(2.65e7 * measures.SLOPE + measures.INTERCEPT) == 3585
    assert measures.comparisons_within(3600) == 26608592
    assert [measures.rounds(1024, k) for k in ("serial", "parallel", "sort")] == [1024, 10, 55]


def test_planner_falls_back_and_refuses(spark):
    a, b = snapshots(spark, SF, "customer")
    assert planner.choose(a, b, LinkParams(t=1, d=32, l=4)).scheme == "all pairs"
    assert planner.choose(a, b, LinkParams(t=3, d=1, l=256)).scheme == "smoothed blocking"
    with pytest.raises(ValueError):
        planner.choose(a, b, SMALL, budget=1)


def test_bins_join_is_broadcast_and_blocking_does_not_shuffle(spark, capsys):
    a, b = snapshots(spark, SF, "customer")
    families.block(a, SMALL).explain()
    assert "Exchange" not in capsys.readouterr().out
    p = SMALL.but(d=2, l=16)
    bins = [smoothing.bins_of(families.block(x, p), x.count(), p, k) for k, x in enumerate((a, b))]
    joined = binjoin.fast_join(*bins)
    joined.count()
    joined.explain()
    assert "CartesianProduct" not in capsys.readouterr().out


def test_clusters(spark):
    pairs = spark.createDataFrame([(5, 4), (4, 3), (9, 8), (3, 1), (1, 1)], "rid_a long, rid_b long")
    assert rows(linkage.clusters(pairs)) == [(1, 1), (3, 1), (4, 1), (5, 1), (8, 8), (9, 8)]
    assert rows(linkage.clusters(pairs.where("rid_a > 100"))) == []


def test_streamed_batches_are_smoothed_alike(spark):
    from oblink.streaming.streams import smoothed_batches

    a, _ = snapshots(spark, SF, "customer")
    got = smoothed_batches(spark, a, SMALL.but(d=1, l=8)).collect()
    assert got and all(r["bins"] == 16 and r["slots"] >= 16 for r in got)


def test_queries_and_oracles_agree_in_names():
    from oblink import registry

    q, o = registry.queries(), registry.oracle_sql()
    assert set(o) <= set(q) and len(q) > 140
