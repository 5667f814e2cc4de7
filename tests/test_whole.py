"""Whole jobs: what a cut of texts, rows, sizes or trials would lose."""

import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from oblink.functions.hashing import phash_int
from oblink.operators import compare, families
from oblink.plans import linkage
from oblink.plans.params import SMALL
from oblink.queries import measured
from oblink.queries.core import PD, turn_id
from oblink.sources.tables import snapshots, table

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def run(spark, name, sf):
    return rows(__spark_entry__.queries()[name](spark, str(sf)))


# ---- documents


def test_documents_that_only_open_alike_are_no_copies(spark, tmp_path):
    head = "licence line " * 40  # over 400 characters
    texts = [head + "x", head + "y", head + "x", "short", "short", None, None, head + "y"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert run(spark, "q_dedupe_documents", tmp_path) == [(0, 2), (1, 7), (3, 4)]
    assert run(spark, "q_link_documents", tmp_path) == [(4, 3)]


def test_whole_texts_link_as_with_signatures(spark):
    d = table(spark, SF, "documents").select(F.col("doc_id").alias("rid"), F.col("text").alias("rec"))
    want = rows(linkage.dedupe(d, PD, compare.exact()))
    assert want and run(spark, "q_dedupe_documents", SF) == want
    sides = [d.where(F.col("rid") % 2 == k) for k in (0, 1)]
    assert run(spark, "q_link_documents", SF) == rows(linkage.link_plain(*sides, PD, compare.exact()))


def test_ids_of_two_parties_may_coincide(spark):
    a, b = (spark.createDataFrame(x, "rid long, rec string") for x in ([(1, "p"), (2, "q"), (3, "p")], [(1, "q"), (2, "p"), (3, "r")]))
    assert rows(linkage.link_equal(a, b)) == [(1, 2), (2, 1), (3, 2)]


# ---- conversations


def test_long_turns_and_long_conversations_are_deduplicated(spark, tmp_path):
    long_ = "turn " * 500  # 2500 characters
    data = [(0, 0, long_), (1, 0, long_ + "x"), (2, 5, long_), (1, 1000, "again"), (2, 0, "again"), (2, 1, long_ + "x")]
    spark.createDataFrame(data, "conv_id long, turn long, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    far = -1 - ((1 << 32) + 1000)
    assert run(spark, "q_dedupe_conversations", tmp_path) == sorted([(0, 2005), (1000, 2001), (far, 2000)])


def test_turn_ids_never_collide(spark):
    data = [(c, t) for c in (0, 1, 2, 999, 1 << 29) for t in (0, 1, 999, 1000, 1001, 1999, 2000, (1 << 32) - 1)]
    df = spark.createDataFrame(data, "c long, t long")
    assert df.select(turn_id(F.col("c"), F.col("t")).alias("i")).distinct().count() == len(data)
    with pytest.raises(Exception, match="too large"):
        df.limit(1).select(turn_id(F.lit(1 << 40), F.lit(1000))).collect()


# ---- leakage


def test_leakage_is_registered_at_the_published_size():
    assert (measured.PAPER_N, measured.PAPER_L, measured.PAPER_D, measured.PAPER_TRIALS) == (10_000, 1024, 32, 10_000)
    assert {"q_leakage_paper_hist", "q_leakage_paper_entropy"} <= set(__spark_entry__.queries())


def test_leakage_counts_equal_brute_force(spark):
    got, n, sigma = measured.leakage_paper(spark, SF, trials=5, n=300, l=16, d=3)
    own = sorted(r[0] for r in table(spark, SF, "orders").select("o_orderkey").collect())[:300]
    assert (n, sigma) == (300, 19)

    def mix(x):
        m = (1 << 64) - 1
        x = (x ^ x >> 30) * 0xBF58476D1CE4E5B9 & m
        x = (x ^ x >> 27) * 0x94D049BB133111EB & m
        return x ^ x >> 31

    def sizes(who, ids):
        return Counter((r, (mix((mix(who * 64 + r + 1) + mix(i + 1)) % (1 << 64)) >> 32) % 16) for r in range(3) for i in ids)

    a, want = sizes(0, own), []
    for t in range(5):
        b = sizes(t + 1, range(300))
        want.append((t, sum(-(-k // sigma) * -(-b[x] // sigma) for x, k in a.items())))
    assert rows(got) == want


def test_fewer_orders_give_their_own_n(spark):
    assert measured.leakage_paper(spark, SF, trials=1)[1] == 1500


# ---- sizes


def test_published_grids_are_registered():
    q = __spark_entry__.queries()
    assert {f"q_sweep_{w}_{n}_published" for w in "tdl" for n in ("customer", "part")} <= set(q)
    assert [p.d for p in measured.published_points("part", "d")] == [4, 8, 16, 32, 64]
    assert [p.l for p in measured.published_points("part", "l")] == [512, 1024, 2048, 4096, 8192]


def brute(sides, n, l, d):
    """c of the first n bin rows (tuples of d bins) of both sides."""
    s = [max(1, math.ceil(min(n, len(x)) / l)) for x in sides]
    a, b = (Counter((r, row[r]) for row in x[:n] for r in range(d)) for x in sides)
    return sum(-(-k // s[0]) * -(-b[x] // s[1]) for x, k in a.items()) * s[0] * s[1]


@pytest.mark.parametrize("budget", [3, 2000, 10**9])
def test_largest_size_within_a_budget(spark, budget):
    p = SMALL.but(d=2, l=16)
    sides = []
    for x in snapshots(spark, SF, "customer"):
        by = {}
        for rid, dup, b in families.block(x, p).collect():
            by.setdefault(rid, {})[dup] = b
        sides.append([by[r] for r in sorted(by)])
    whole = max(map(len, sides))
    got = {r["size"]: r for r in measured.size_search(spark, SF, "customer", p, budget).collect()}
    assert got["whole"]["c"] == brute(sides, whole, 16, 2)
    best = max(n for n in range(whole + 1) if brute(sides, n, 16, 2) <= budget)
    assert got["largest within"]["n_a"] == min(best, len(sides[0])) and got["largest within"]["within_hour"]


def test_efficiency_reaches_the_whole_table(spark):
    keys = sorted(r[0] for r in table(spark, SF, "orders").select("o_orderkey").collect())
    sides = [[phash_int(f"w1:{k}") % 65536 for k in keys if k % 2 == side] for side in (0, 1)]
    whole, want = min(map(len, sides)), []
    for n in (256, whole):
        a, b = (Counter(x[:n]) for x in sides)
        m = sum(k * b[v] for v, k in a.items())
        want += [(n, l, brute([[(v * l // 65536,) for v in x] for x in sides], n, l, 1), m) for l in (64, 256, 1024)]
    assert rows(measured.efficiency_whole(spark, SF)) == sorted(want)
