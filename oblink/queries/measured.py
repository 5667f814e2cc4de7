"""Queries of baselines, measures, views and experiment workloads."""

from __future__ import annotations

import math
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.functions import grams, shares, udfs
from oblink.functions.hashing import phash as phash_col
from oblink.operators import baselines, binjoin, compare, families, scan, smoothing
from oblink.plans import linkage, measures, views
from oblink.plans.params import LinkParams
from oblink.queries.base import PARAMS, bins_sql, linked_sql, party_sql, perms_sql, phash, query, smoothed_sql
from oblink.queries.core import P2, P4, P, _ints, _prepared
from oblink.sources.tables import least_keys, snapshots, stored, table

EPSILON, DELTA = 1.6, 1e-5


def _n(spark, sf, name="customer") -> list[int]:
    return [x.count() for x in snapshots(spark, sf, name)]


def _candidates(binned: list[DataFrame]) -> DataFrame:
    return baselines.plain_blocking(*binned)


# ---- baselines


@query("q_all_pairs_match", f"WITH {party_sql('customer')} SELECT a.rid AS rid_a, b.rid AS rid_b FROM a JOIN b ON levenshtein(a.rec, b.rec) < 3")
def _(spark, sf):
    return baselines.all_pairs(*snapshots(spark, sf, "customer"), compare.edit(3))


@query("q_plain_blocking", f"WITH {linked_sql('customer', P4)} SELECT x.dup, x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin")
def _(spark, sf):
    return _candidates([stored(families.block(x, P4), "binned") for x in snapshots(spark, sf, "customer")])


@query("q_worst_case_padding", f"WITH {party_sql('customer')} SELECT CAST({P.d * P.l} * (SELECT count(*) FROM a) * (SELECT count(*) FROM b) AS BIGINT) AS c")
def _(spark, sf):
    return spark.createDataFrame([(baselines.worst_case_comparisons(*_n(spark, sf), P.d, P.l),)], "c long")


@query("q_max_bin_padding", f"WITH {linked_sql('customer', P)}, x AS (SELECT dup, max(n) AS m FROM (SELECT dup, bin, count(*) AS n FROM ba GROUP BY ALL) GROUP BY dup), y AS (SELECT dup, max(n) AS m FROM (SELECT dup, bin, count(*) AS n FROM bb GROUP BY ALL) GROUP BY dup) SELECT x.dup, x.m * y.m * {P.l} AS c FROM x JOIN y USING (dup)")
def _(spark, sf):
    return baselines.padded_to_largest(*[families.bin_sizes(x) for x in _prepared(spark, sf, "customer", P)[1]], P.l)


def _dp_sql(party: str, side: int, p: LinkParams) -> str:
    scale, shift = baselines.noise_scale(EPSILON, DELTA, p.d)
    key = f"'{p.seed}|noise|' || '{side}|' || d.i || '|' || s.i"
    u = f"(({phash(key)} + 0.5) / 268435456 - 0.5)"
    return f"SELECT CAST(d.i AS INT) AS dup, CAST(s.i AS INT) AS bin, coalesce(n.cnt, 0) AS cnt, coalesce(n.cnt, 0) + greatest(0, CAST(ceil(round({shift!r} - {scale!r} * sign({u}) * ln(1 - 2 * abs({u})), 6)) AS BIGINT)) AS padded FROM range({p.d}) d(i) CROSS JOIN range({p.l}) s(i) LEFT JOIN (SELECT dup, bin, count(*) AS cnt FROM {party} GROUP BY ALL) n ON n.dup = d.i AND n.bin = s.i"


@query("q_dp_padding", f"WITH {linked_sql('customer', P4)} {_dp_sql('ba', 0, P4)}")
def _(spark, sf):
    return baselines.dp_padding(families.bin_sizes(_prepared(spark, sf, "customer", P4)[1][0]), P4.d, P4.l, EPSILON, DELTA, P.seed, 0)


@query("q_sorted_neighbourhood", f"WITH {party_sql('customer')}, u AS (SELECT rid, reverse(rec) AS k, 1 AS tid FROM a UNION ALL SELECT rid, reverse(rec), 2 FROM b), n AS (SELECT *, row_number() OVER (ORDER BY k, tid, rid) - 1 AS pos FROM u) SELECT x.rid AS rid_a, y.rid AS rid_b FROM n x JOIN n y ON x.tid = 1 AND y.tid = 2 AND abs(x.pos - y.pos) <= 10")
def _(spark, sf):
    return baselines.sorted_neighbourhood(*snapshots(spark, sf, "customer"), 10, F.reverse("rec"))


@query("q_ground_truth", f"WITH {party_sql('customer')} SELECT a.rid AS rid_a, b.rid AS rid_b FROM a JOIN b USING (truth_key)")
def _(spark, sf):
    return baselines.exact_truth(*snapshots(spark, sf, "customer"))


_SCHEMES = f"""WITH {smoothed_sql('customer', P4)}, na AS (SELECT count(*) AS n FROM a), nb AS (SELECT count(*) AS n FROM b),
cand AS (SELECT DISTINCT x.rid AS ra, y.rid AS rb FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin WHERE x.rid = y.rid), truth AS (SELECT count(*) AS n FROM a JOIN b USING (truth_key)),
rec AS (SELECT round((SELECT count(*) FROM cand) / CAST((SELECT n FROM truth) AS DOUBLE), 6) AS r),
pa AS ({_dp_sql('ba', 0, P4)}), pb AS ({_dp_sql('bb', 1, P4)}),
o AS (SELECT reverse(rec) AS k, 1 AS tid, rid FROM a UNION ALL SELECT reverse(rec), 2, rid FROM b), w AS (SELECT *, row_number() OVER (ORDER BY k, tid, rid) - 1 AS pos FROM o)
SELECT 'all pairs' AS scheme, CAST((SELECT n FROM na) * (SELECT n FROM nb) AS BIGINT) AS c, 1.0 AS recall
UNION ALL SELECT 'plain blocking', (SELECT count(*) FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin), r FROM rec
UNION ALL SELECT 'noisy padding', (SELECT CAST(sum(pa.padded * pb.padded) AS BIGINT) FROM pa JOIN pb USING (dup, bin)), r FROM rec
UNION ALL SELECT 'sorted neighbourhood', (SELECT count(*) FROM w x JOIN w y ON x.tid = 1 AND y.tid = 2 AND abs(x.pos - y.pos) <= 10), round((SELECT count(*) FROM w x JOIN w y ON x.tid = 1 AND y.tid = 2 AND x.rid = y.rid AND abs(x.pos - y.pos) <= 10) / CAST((SELECT n FROM truth) AS DOUBLE), 6)
UNION ALL SELECT 'smoothed blocking', (SELECT count(*) * (SELECT sigma FROM sa_s) * (SELECT sigma FROM sb_s) FROM sa JOIN sb ON sa.dup = sb.dup AND sa.tag = sb.tag), r FROM rec"""


@query("q_scheme_comparison", _SCHEMES)
def _(spark, sf):
    (a, b), binned, bins, sigma = _prepared(spark, sf, "customer", P4)
    n, truth = _n(spark, sf), baselines.exact_truth(a, b)
    near = stored(baselines.sorted_neighbourhood(a, b, 10, F.reverse("rec")), "pairs")
    noisy = [baselines.dp_padding(families.bin_sizes(x), P4.d, P4.l, EPSILON, DELTA, P.seed, k) for k, x in enumerate(binned)]
    r = measures.recall(truth, baselines.blocked_among(truth, *binned)).first()["recall"]
    c_noisy = noisy[0].join(noisy[1].withColumnRenamed("padded", "other"), ["dup", "bin"]).agg(F.sum(F.col("padded") * F.col("other"))).first()[0]
    rows = [
        ("all pairs", n[0] * n[1], 1.0),
        ("plain blocking", baselines.blocked_comparisons(*[families.bin_sizes(x) for x in binned]), r),
        ("noisy padding", c_noisy, r),
        ("sorted neighbourhood", near.count(), measures.recall(truth, near).first()["recall"]),
        ("smoothed blocking", measures.cost(*bins, *sigma).first()["c"], r),
    ]
    return spark.createDataFrame(rows, "scheme string, c long, recall double")


# ---- measures

_COST = f"WITH {smoothed_sql('customer', P)}, j AS (SELECT sa.real_cnt AS x, sb.real_cnt AS y FROM sa JOIN sb ON sa.dup = sb.dup AND sa.tag = sb.tag), g AS (SELECT count(*) AS n, CAST(sum(x * y) AS BIGINT) AS r FROM j)"


@query("q_comparisons", _COST + " SELECT n * (SELECT sigma FROM sa_s) * (SELECT sigma FROM sb_s) AS c FROM g")
def _(spark, sf):
    _, _, bins, sigma = _prepared(spark, sf, "customer", P)
    return measures.cost(*bins, *sigma).select("c")


@query("q_real_comparisons", _COST + " SELECT r AS c_real, n * (SELECT sigma FROM sa_s) * (SELECT sigma FROM sb_s) - r AS c_pad, n AS bin_pairs FROM g")
def _(spark, sf):
    _, _, bins, sigma = _prepared(spark, sf, "customer", P)
    return measures.cost(*bins, *sigma).select("c_real", "c_pad", "bin_pairs")


@query("q_recall", f"WITH {linked_sql('customer', P)}, f AS (SELECT count(DISTINCT x.rid) AS n FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin AND x.rid = y.rid), t AS (SELECT count(*) AS n FROM a JOIN b USING (truth_key)) SELECT t.n AS n_true, f.n AS n_found, round(f.n / CAST(t.n AS DOUBLE), 6) AS recall FROM t, f")
def _(spark, sf):
    (a, b), binned, _, _ = _prepared(spark, sf, "customer", P)
    truth = baselines.exact_truth(a, b)
    return measures.recall(truth, baselines.blocked_among(truth, *binned))


@query("q_quality", f"WITH {linked_sql('customer', P4)}, m AS (SELECT DISTINCT x.rid AS ra, y.rid AS rb FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin JOIN a ON a.rid = x.rid JOIN b ON b.rid = y.rid WHERE levenshtein(a.rec, b.rec) < 3), s AS (SELECT (SELECT count(*) FROM m) AS nm, (SELECT count(*) FROM a JOIN b USING (truth_key)) AS nt, (SELECT count(*) FROM m WHERE ra = rb) AS nb, (SELECT count(*) FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin) AS c, (SELECT count(*) FROM a) AS na, (SELECT count(*) FROM b) AS nn) SELECT nm AS n_matches, nt AS n_true, nb AS n_both, round(nb / CAST(nm AS DOUBLE), 6) AS prec, round(nb / CAST(nt AS DOUBLE), 6) AS recall, round(2.0 * nb / CAST(nm + nt AS DOUBLE), 6) AS f1, round(1 - c / CAST(na * nn AS DOUBLE), 6) AS reduction, round(nb / CAST(c AS DOUBLE), 6) AS pair_quality FROM s")
def _(spark, sf):
    (a, b), binned, _, _ = _prepared(spark, sf, "customer", P4)
    found = stored(linkage.link_plain(a, b, P4, compare.edit(3)), "matches")
    return measures.quality(found, baselines.exact_truth(a, b), baselines.blocked_comparisons(*[families.bin_sizes(x) for x in binned]), *_n(spark, sf))


@query("q_padding_overhead", f"WITH {smoothed_sql('customer', P)} SELECT CAST(sum(real_cnt) AS BIGINT) AS real, CAST(sum(pad_cnt) AS BIGINT) AS pads, CAST(sum(real_cnt + pad_cnt) AS BIGINT) AS slots, round(sum(real_cnt + pad_cnt) / CAST(sum(real_cnt) AS DOUBLE), 6) AS factor FROM sa")
def _(spark, sf):
    return measures.padding_overhead(_prepared(spark, sf, "customer", P)[2][0])


@query("q_bin_skew", f"WITH {smoothed_sql('customer', P)} SELECT 'before' AS stage, max(cnt) AS largest, round(avg(cnt), 6) AS mean, round(stddev_pop(cnt), 6) AS sd FROM sa_n UNION ALL SELECT 'after', CAST(max(real_cnt + pad_cnt) AS BIGINT), round(avg(real_cnt + pad_cnt), 6), round(stddev_pop(real_cnt + pad_cnt), 6) FROM sa")
def _(spark, sf):
    _, binned, bins, _ = _prepared(spark, sf, "customer", P)
    before = measures.bin_skew(families.bin_sizes(binned[0]), "cnt").select(F.lit("before").alias("stage"), "*")
    return before.union(measures.bin_skew(bins[0].withColumn("size", F.col("real_cnt") + F.col("pad_cnt")), "size").select(F.lit("after"), "*"))


@query("q_collision_model", "SELECT i / 20.0 AS j, t.t AS t, round(1 - pow(1 - (pow(i / 20.0, t.t) + (1 - pow(i / 20.0, t.t)) / 1024), 32), 6) AS hit FROM range(21) x(i), (VALUES (1), (2), (3), (4)) t(t)")
def _(spark, sf):
    j = spark.range(21).select((F.col("id") / 20.0).alias("j"))
    out = None
    for t in (1, 2, 3, 4):
        one = j.select("j", F.lit(t).alias("t"), F.round(measures.collision_probability(F.col("j"), t, 32, 1024), 6).alias("hit"))
        out = one if out is None else out.union(one)
    return out


@query("q_time_model", "SELECT CAST(i * 1000000 AS BIGINT) AS c, round(i * 1000000 * 0.000135 + 7.84, 6) AS secs FROM range(0, 31) t(i)")
def _(spark, sf):
    return spark.range(31).select((F.col("id") * 1_000_000).alias("c"), F.round(measures.seconds(F.col("id") * 1_000_000), 6).alias("secs"))


@query("q_time_fit", "SELECT round(regr_slope(s, c), 9) AS slope, round(regr_intercept(s, c), 4) AS intercept, round(regr_r2(s, c), 6) AS r2 FROM (SELECT i * 1000000.0 AS c, i * 1000000.0 * 0.000135 + 7.84 + ((i * 7) % 5 - 2) / 10.0 AS s FROM range(1, 31) t(i))")
def _(spark, sf):
    runs = spark.range(1, 31).select((F.col("id") * 1e6).alias("c"), (F.col("id") * 1e6 * measures.SLOPE + measures.INTERCEPT + ((F.col("id") * 7) % 5 - 2) / 10.0).alias("s"))
    return runs.agg(F.round(F.regr_slope("s", "c"), 9).alias("slope"), F.round(F.regr_intercept("s", "c"), 4).alias("intercept"), F.round(F.regr_r2("s", "c"), 6).alias("r2"))


@query("q_budget_inverse", "SELECT CAST(h AS INT) AS hours, CAST(floor((h * 3600 - 7.84) / 0.000135) AS BIGINT) AS c FROM range(1, 25) t(h)")
def _(spark, sf):
    return spark.createDataFrame([(h, measures.comparisons_within(3600 * h)) for h in range(1, 25)], "hours int, c long")


@query("q_round_counts", "SELECT CAST(pow(2, i) AS BIGINT) AS n, CAST(pow(2, i) AS BIGINT) AS serial, CAST(i AS BIGINT) AS parallel, CAST(i AS BIGINT) AS hops, CAST(i * (i + 1) / 2 AS BIGINT) AS sort FROM range(1, 21) t(i)")
def _(spark, sf):
    return spark.createDataFrame([(1 << i, *[measures.rounds(1 << i, k) for k in ("serial", "parallel", "hops", "sort")]) for i in range(1, 21)], "n long, serial long, parallel long, hops long, sort long")


TRIALS, LEAK_N, LEAK_L, LEAK_D = 200, 1000, 128, 4


def leakage(spark, sf, trials: int = TRIALS, n: int = LEAK_N, l: int = LEAK_L, d: int = LEAK_D) -> DataFrame:
    """(trial, c): comparisons of one fixed table with random partners. Only bin counts are made: one partial count by
    (trial, dup, bin), one sum by trial."""
    own = table(spark, sf, "orders").where(F.col("o_orderkey") < n).select(F.col("o_orderkey").alias("i"))
    sigma = smoothing.capacity(n, l)

    def chunks(df: DataFrame, *keys: str) -> DataFrame:
        return df.groupBy(*keys, "dup", "bin").agg(F.ceil(F.count("*") / sigma).alias("k"))

    def bin_(who, i):
        return (phash_col(F.lit("leak|"), who, F.lit("|"), F.col("dup"), F.lit("|"), i) % l).cast("int")

    reps = F.explode(F.sequence(F.lit(0), F.lit(d - 1))).alias("dup")
    a = chunks(own.select("i", reps).select("dup", bin_(F.lit("own"), F.col("i")).alias("bin")), )
    draws = spark.range(trials * n).select(F.expr(f"id div {n}").alias("trial"), (F.col("id") % n).alias("i"), reps)
    b = chunks(draws.select("trial", "dup", bin_(F.col("trial"), F.col("i")).alias("bin")), "trial")
    return b.join(F.broadcast(a.withColumnRenamed("k", "ka")), ["dup", "bin"]).groupBy("trial").agg((F.sum(F.col("k") * F.col("ka")) * sigma * sigma).cast("long").alias("c"))


_s = math.ceil(LEAK_N / LEAK_L)
_bin = lambda who, i: f"CAST({phash(f'{chr(39)}leak|{chr(39)} || {who} || {chr(39)}|{chr(39)} || d.d || {chr(39)}|{chr(39)} || {i}')} % {LEAK_L} AS INT)"
_LEAK = f"""WITH a AS (SELECT dup, bin, CAST(ceil(count(*) / {_s}.0) AS BIGINT) AS k FROM (SELECT d.d AS dup, {_bin("'own'", 'o_orderkey')} AS bin FROM orders, range({LEAK_D}) d(d) WHERE o_orderkey < {LEAK_N}) GROUP BY ALL),
b AS (SELECT trial, dup, bin, CAST(ceil(count(*) / {_s}.0) AS BIGINT) AS k FROM (SELECT t.t AS trial, d.d AS dup, {_bin('t.t', 'i.i')} AS bin FROM range({TRIALS}) t(t), range({LEAK_N}) i(i), range({LEAK_D}) d(d)) GROUP BY ALL),
c AS (SELECT trial, CAST(sum(a.k * b.k) * {_s * _s} AS BIGINT) AS c FROM b JOIN a USING (dup, bin) GROUP BY trial)"""


@query("q_leakage_hist", _LEAK + " SELECT c, count(*) AS n FROM c GROUP BY c")
def _(spark, sf):
    return leakage(spark, sf).groupBy("c").agg(F.count("*").alias("n"))


@query("q_leakage_entropy", _LEAK + ", h AS (SELECT c, count(*) AS m FROM c GROUP BY c) SELECT (SELECT round(-sum(m / 200.0 * log2(m / 200.0)), 6) FROM h) AS bits, round(avg(c), 6) AS mean, round(stddev_samp(c), 6) AS sd, round(0.5 * log2(2 * pi() * exp(1) * round(stddev_samp(c), 6) * round(stddev_samp(c), 6)), 4) AS normal_bits FROM " + f"(SELECT c // {_s * _s} AS c FROM c) x")
def _(spark, sf):
    """Of joined bin pairs: c moves in steps of sigma squared."""
    return measures.entropy(stored(leakage(spark, sf).select(F.expr(f"c div {_s * _s}").alias("c")), "trials"), "c")


#: The published experiment: records a party, bins, repetitions, random partners.
PAPER_N, PAPER_L, PAPER_D, PAPER_TRIALS = 10_000, 1024, 32, 10_000


def mixed(x: np.ndarray) -> np.ndarray:
    """64 well-mixed bits of each 64-bit number."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def random_bins(who: int, ids: np.ndarray, d: int, l: int) -> np.ndarray:
    """(d, len(ids)) bins: seeded hashes of (who, repetition, id)."""
    with np.errstate(over="ignore"):
        key = mixed(np.uint64(who) * np.uint64(PAPER_D * 2) + np.arange(1, d + 1, dtype=np.uint64))
        return (mixed(key[:, None] + mixed(ids.astype(np.uint64) + np.uint64(1))[None, :]) >> np.uint64(32)) % np.uint64(l)


def chunk_counts(binned: np.ndarray, l: int, sigma: int) -> np.ndarray:
    """Smoothed bins with records, by repetition and bin."""
    d = len(binned)
    flat = (binned + (np.arange(d, dtype=np.uint64) * np.uint64(l))[:, None]).ravel().astype(np.int64)
    return -(-np.bincount(flat, minlength=d * l) // sigma)


def leakage_paper(spark, sf, trials: int = PAPER_TRIALS, n: int = PAPER_N, l: int = PAPER_L, d: int = PAPER_D) -> tuple[DataFrame, int, int]:
    """((trial, pairs), n, sigma): joined bin pairs of one fixed table, the n least orders, with random partners of its size;
    c is pairs times sigma squared. A table of fewer orders gives its own n. A trial is one histogram in a worker and one
    row; nothing is shuffled."""
    if d > 2 * PAPER_D - 1:  # keys of random_bins
        raise ValueError("too many repetitions")
    own = np.array([r[0] for r in least_keys(table(spark, sf, "orders"), "o_orderkey", n).select("o_orderkey").collect()], np.int64)
    n = len(own)
    sigma = smoothing.capacity(n, l)
    ka = chunk_counts(random_bins(0, own, d, l), l, sigma)

    def run(batches):
        for pdf in batches:
            pairs = [int((ka * chunk_counts(random_bins(t + 1, np.arange(n), d, l), l, sigma)).sum()) for t in pdf["id"]]
            yield pd.DataFrame({"trial": pdf["id"], "pairs": np.array(pairs, np.int64)})

    return spark.range(0, trials, 1, min(trials, 96)).mapInPandas(run, "trial long, pairs long"), n, sigma


@query("q_leakage_paper_hist")
def _(spark, sf):
    got, n, sigma = leakage_paper(spark, sf)
    return got.groupBy((F.col("pairs") * sigma * sigma).alias("c")).agg(F.count("*").alias("trials")).select(F.lit(n).alias("n"), "c", "trials")


@query("q_leakage_paper_entropy")
def _(spark, sf):
    """Bits of c, beside the most that so many trials can show."""
    got, n, _ = leakage_paper(spark, sf)
    e = measures.entropy(stored(got.select("pairs"), "trials"), "pairs")
    return e.select(F.lit(n).alias("n"), F.lit(PAPER_TRIALS).alias("trials"), F.lit(round(math.log2(PAPER_TRIALS), 4)).alias("ceiling"), "*")


@query("q_udaf_entropy", "WITH c AS (SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY o_orderstatus, o_orderpriority), p AS (SELECT *, sum(n) OVER (PARTITION BY o_orderstatus) AS t FROM c) SELECT o_orderstatus, round(-sum(CAST(n AS DOUBLE) / t * log2(CAST(n AS DOUBLE) / t)), 6) AS bits FROM p GROUP BY o_orderstatus")
def _(spark, sf):
    return table(spark, sf, "orders").groupBy("o_orderstatus").agg(udfs.entropy_of()("o_orderpriority").alias("bits"))


@query("q_compare_batches", f"WITH {linked_sql('customer', P2)} SELECT x.dup, x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin JOIN a ON a.rid = x.rid JOIN b ON b.rid = y.rid WHERE a.rec = b.rec".replace("SELECT x.dup, x.rid", "SELECT DISTINCT x.rid"))
def _(spark, sf):
    (a, b), binned, bins, sigma = _prepared(spark, sf, "customer", P2)
    filled = [udfs.filled_bins(smoothing.slots_of(x, y, s, P.seed), z) for x, y, s, z in zip(binned, bins, sigma, (a, b), strict=True)]
    left, right = (f.select("dup", F.col("sbin").alias(f"sbin_{c}"), F.col("records").alias(n)) for f, c, n in ((filled[0], "a", "left"), (filled[1], "b", "right")))
    joined = binjoin.fast_join(*bins).where("tag >= 0").join(left, ["dup", "sbin_a"]).join(right, ["dup", "sbin_b"])
    return udfs.compare_in_bins(joined, lambda x, y: x == y).distinct()


@query("q_output_neighbours", f"WITH {linked_sql('customer', P2)}, free AS (SELECT min(rid) AS rid FROM a WHERE truth_key NOT IN (SELECT truth_key FROM b)) SELECT CAST(count(*) AS BIGINT) AS moved FROM (SELECT rid, dup, bin FROM ba WHERE rid = (SELECT rid FROM free)) x JOIN (SELECT 0) ON true")
def _(spark, sf):
    """Repetitions in which the replaced record may have changed its bin: all of its rows, and no other record's."""
    a, b = snapshots(spark, sf, "customer")
    other = views.output_neighbours(a, baselines.exact_truth(a, b), "a", "\x01 replaced \x01")
    changed = other.join(a.select("rid", F.col("rec").alias("old")), "rid").where(F.col("rec") != F.col("old"))
    return families.block(changed, P2).agg(F.count("*").alias("moved"))


# ---- views and shares

_SHAPE = f"WITH {smoothed_sql('customer', P)}"


@query("q_view_shape", _SHAPE + " SELECT dup, count(*) AS bins, CAST(sum(real_cnt + pad_cnt) AS BIGINT) AS slots FROM sa GROUP BY dup")
def _(spark, sf):
    return views.shape(_prepared(spark, sf, "customer", P)[2][0])


@query("q_simulated_view", _SHAPE + f", m AS (SELECT count(*) AS n FROM a JOIN b USING (truth_key)), j AS (SELECT count(*) AS n FROM sa JOIN sb ON sa.dup = sb.dup AND sa.tag = sb.tag) SELECT 'prepare' AS stage, 'bins' AS what, CAST({2 * P.d * P.l} AS BIGINT) AS amount UNION ALL SELECT 'prepare', 'slots', {2 * P.d * P.l} * sigma FROM sb_s UNION ALL SELECT 'prepare', 'sizes', 1 UNION ALL SELECT 'join', 'bin_pairs', n FROM j UNION ALL SELECT 'compare', 'comparisons', n * (SELECT sigma FROM sa_s) * (SELECT sigma FROM sb_s) FROM j UNION ALL SELECT 'release', 'records', n FROM m")
def _(spark, sf):
    (a, b), _, bins, sigma = _prepared(spark, sf, "customer", P)
    c = measures.cost(*bins, *sigma).first()["c"]
    return views.simulate(spark, *_n(spark, sf), baselines.exact_truth(a, b).count(), c, P)


@query("q_real_view", _SHAPE + f", m AS (SELECT count(*) AS n FROM a JOIN b USING (truth_key)), j AS (SELECT count(*) AS n FROM sa JOIN sb ON sa.dup = sb.dup AND sa.tag = sb.tag) SELECT 'prepare' AS stage, 'bins' AS what, count(*) AS amount FROM sb UNION ALL SELECT 'prepare', 'slots', CAST(sum(real_cnt + pad_cnt) AS BIGINT) FROM sb UNION ALL SELECT 'prepare', 'sizes', count(DISTINCT real_cnt + pad_cnt) FROM sb UNION ALL SELECT 'join', 'bin_pairs', n FROM j UNION ALL SELECT 'compare', 'comparisons', n * (SELECT sigma FROM sa_s) * (SELECT sigma FROM sb_s) FROM j UNION ALL SELECT 'release', 'records', n FROM m")
def _(spark, sf):
    (a, b), _, bins, sigma = _prepared(spark, sf, "customer", P)
    return views.real(bins[1], *sigma, binjoin.fast_join(*bins), baselines.exact_truth(a, b).count())


_scale, _shift = baselines.noise_scale(EPSILON, DELTA, 4)


@query("q_dp_ratio", f"WITH f AS (SELECT CAST(k AS INT) AS k, CASE WHEN k < {_shift!r} THEN 0.5 * exp((k - {_shift!r}) / {_scale!r}) ELSE 1 - 0.5 * exp(-(k - {_shift!r}) / {_scale!r}) END AS f FROM range(0, 120) t(k)), p AS (SELECT k, f - lag(f) OVER (ORDER BY k) AS p FROM f) SELECT round(max(abs(ln(p / q))), 4) AS log_ratio, round({EPSILON} / 8, 4) AS per_bin FROM (SELECT p, lag(p) OVER (ORDER BY k) AS q FROM p) WHERE q IS NOT NULL")
def _(spark, sf):
    return spark.createDataFrame([(round(views.dp_ratio(EPSILON, DELTA, 4, 120), 4), round(EPSILON / 8, 4))], "log_ratio double, per_bin double")


_GROUP = (1, 4, 16)


def _shift_sql(k: int) -> str:
    moved = f"SELECT dup, bin FROM ba WHERE rid NOT IN (SELECT rid FROM a ORDER BY rid DESC LIMIT {k}) UNION ALL SELECT dup, bin FROM ba, range({k}) WHERE rid = (SELECT min(rid) FROM a)"
    lengths = lambda rows: f"(SELECT {2 * P2.d * P2.l} * ceil(count(*) / {P2.d * P2.l}.0) FROM ({rows}))"
    largest = lambda rows: f"(SELECT sum(m) * {P2.l} FROM (SELECT max(n) AS m FROM (SELECT dup, bin, count(*) AS n FROM ({rows}) GROUP BY ALL) GROUP BY dup))"
    old = "SELECT dup, bin FROM ba"
    return f"SELECT CAST({k} AS INT) AS k, CAST(sum(abs(coalesce(x.n, 0) - coalesce(y.n, 0))) AS BIGINT) AS plain_shift, CAST(abs({largest(old)} - {largest(moved)}) AS BIGINT) AS largest_shift, CAST(abs({lengths(old)} - {lengths(moved)}) AS BIGINT) AS smoothed_shift FROM (SELECT dup, bin, count(*) AS n FROM ba GROUP BY ALL) x FULL JOIN (SELECT dup, bin, count(*) AS n FROM ({moved}) GROUP BY ALL) y USING (dup, bin)"


@query("q_group_shift", f"WITH {linked_sql('customer', P2)} " + " UNION ALL ".join(_shift_sql(k) for k in _GROUP))
def _(spark, sf):
    """k records are replaced by copies of one: how far released lengths move, summed over bins and repetitions. Lengths of
    unpadded bins show the group, and so does padding to the largest bin; those of smoothed bins don't move."""
    (a, _), binned, bins, _ = _prepared(spark, sf, "customer", P2)
    first, n, old, out = a.agg(F.min("rid")).first()[0], a.count(), families.bin_sizes(binned[0]), None
    for k in _GROUP:
        gone = a.orderBy(F.col("rid").desc()).limit(k).select("rid")
        copies = binned[0].where(F.col("rid") == first).crossJoin(spark.range(k)).select((-1 - F.col("id")).alias("rid"), "dup", "bin")
        moved = binned[0].join(gone, "rid", "left_anti").select("rid", "dup", "bin").union(copies)
        both = old.join(families.bin_sizes(moved).withColumnRenamed("cnt", "now"), ["dup", "bin"], "full")
        plain = both.agg(F.sum(F.abs(F.coalesce("cnt", F.lit(0)) - F.coalesce("now", F.lit(0)))).alias("plain_shift"))
        lengths = [x.agg(F.sum(F.col("real_cnt") + F.col("pad_cnt"))).first()[0] for x in (bins[0], smoothing.bins_of(moved, n, P2, 0))]
        tops = [x.groupBy("dup").agg(F.max("cnt").alias("m")).agg(F.sum("m")).first()[0] * P2.l for x in (old, families.bin_sizes(moved))]
        one = plain.select(F.lit(k).alias("k"), "plain_shift", F.lit(abs(tops[0] - tops[1])).cast("long").alias("largest_shift"), F.lit(abs(lengths[0] - lengths[1])).cast("long").alias("smoothed_shift"))
        out = one if out is None else out.union(one)
    return out


_mask = f"(({phash(chr(39) + 's|hi|' + chr(39) + ' || c_custkey')} << 28) | {phash(chr(39) + 's|lo|' + chr(39) + ' || c_custkey')})"


@query("q_xor_shares", f"SELECT c_custkey, {_mask} AS sh_a, xor(c_custkey, {_mask}) AS sh_b, c_custkey AS joined FROM customer")
def _(spark, sf):
    a, b = shares.split(F.col("c_custkey"), F.col("c_custkey"), "s")
    return table(spark, sf, "customer").select("c_custkey", a.alias("sh_a"), b.alias("sh_b"), shares.join(a, b).alias("joined"))


@query("q_shared_equality", "SELECT c_custkey, c_nationkey = 7 AS same FROM customer")
def _(spark, sf):
    rid = F.col("c_custkey")
    x, y = shares.split(F.col("c_nationkey"), rid, "x"), shares.split(F.lit(7), rid, "y")
    s = shares.equal(x, y, rid, "t")
    return table(spark, sf, "customer").select("c_custkey", (shares.join(*s) == 1).alias("same"))


@query("q_circuit_cost", _COST + f", k AS (SELECT n * (SELECT sigma FROM sa_s) * (SELECT sigma FROM sb_s) AS c, n FROM g) SELECT 'compare_gates' AS part, c * 63 AS amount FROM k UNION ALL SELECT 'compare_depth', 6 UNION ALL SELECT 'scan_gates', CAST(3 * {4 * P.d * P.l} * ceil(log2({4 * P.d * P.l})) * 64 AS BIGINT) UNION ALL SELECT 'sort_gates', CAST({4 * P.d * P.l} * 13 * 14 // 4 * 64 AS BIGINT) UNION ALL SELECT 'distribute_gates', CAST(n * ceil(log2(n)) * 64 AS BIGINT) FROM k")
def _(spark, sf):
    _, _, bins, sigma = _prepared(spark, sf, "customer", P)
    r = measures.cost(*bins, *sigma).first()
    parts = measures.circuit(r["c"], 64, 4 * P.d * P.l, r["bin_pairs"])
    return spark.createDataFrame([(k, int(v)) for k, v in parts.items()], "part string, amount long")


# ---- workloads


def _efficiency(spark, sf, n: int, l: int) -> tuple[DataFrame, int]:
    """Bins of both parties' first n numbers, by equal intervals, smoothed."""
    sides = [_ints(spark, sf, k).where(F.col("rid") < 2 * n) for k in (0, 1)]
    p = LinkParams(t=1, d=1, l=l)
    bins = [smoothing.bins_of(families.IntervalFamily(l).bins(x), n, p, k) for k, x in enumerate(sides)]
    return measures.cost(*bins, smoothing.capacity(n, l), smoothing.capacity(n, l)), n


def _eff_sql(n: int, l: int) -> str:
    v = phash("'w1:' || o_orderkey") + " % 65536"
    side = lambda k: f"SELECT bin, CAST(ceil(count(*) / ceil({n} / {l}.0)) AS BIGINT) AS k FROM (SELECT CAST(floor(({v}) * {l} / 65536) AS INT) AS bin FROM orders WHERE o_orderkey % 2 = {k} AND o_orderkey < {2 * n}) GROUP BY bin"
    return f"SELECT CAST({n} AS INT) AS n, CAST({l} AS INT) AS l, CAST(coalesce(sum(x.k * y.k), 0) * ceil({n} / {l}.0) * ceil({n} / {l}.0) AS BIGINT) AS c FROM ({side(0)}) x JOIN ({side(1)}) y USING (bin)"


_SWEEP = [(n, l) for n in (256, 1024, 4096) for l in (64, 256, 1024)]


@query("q_efficiency_run", _eff_sql(4096, 256))
def _(spark, sf):
    c, n = _efficiency(spark, sf, 4096, 256)
    return c.select(F.lit(n).alias("n"), F.lit(256).alias("l"), "c")


@query("q_efficiency_sweep", " UNION ALL ".join(_eff_sql(n, l) for n, l in _SWEEP))
def _(spark, sf):
    out = None
    for n, l in _SWEEP:
        one = _efficiency(spark, sf, n, l)[0].select(F.lit(n).alias("n"), F.lit(l).alias("l"), "c")
        out = one if out is None else out.union(one)
    return out


def sweep(spark, sf, name: str, points: list[LinkParams]) -> DataFrame:
    """(t, d, l, c, n_found, recall) for each point. Signatures are made once, at the largest t and d; every point is a
    projection of them: sums of the first t minima, the first d repetitions, another last modulus."""
    a, b = snapshots(spark, sf, name)
    p0, t_top, d_top = points[0], max(p.t for p in points), max(p.d for p in points)
    sigs = [stored(x.select("rid", grams.signatures(F.col("rec"), p0.n_gram, t_top, d_top, p0.seed).alias("sig")), "signatures") for x in (a, b)]
    n, truth, rows = _n(spark, sf, name), stored(baselines.exact_truth(a, b), "truth"), []
    for p in points:
        binned = [s.select("rid", F.posexplode(grams.bins_of_signature(F.col("sig"), p.t, p.d, p.l, p.seed, t_top)).alias("dup", "bin")) for s in sigs]
        sigma = [smoothing.capacity(k, p.l, p.sigma_rule) for k in n]
        # Pure pads never meet, so the chunks of real records give c.
        c = measures.cost(*[smoothing.assign(families.bin_sizes(x), s) for x, s in zip(binned, sigma, strict=True)], *sigma).first()["c"]
        keys = [x.join(y.select(F.col("rid"), "truth_key"), "rid") for x, y in zip(binned, (a, b), strict=True)]
        found = keys[0].select("dup", "bin", "truth_key").join(keys[1].select("dup", "bin", "truth_key"), ["dup", "bin", "truth_key"]).select("truth_key").distinct().count()
        rows.append((p.t, p.d, p.l, c, found, round(found / truth.count(), 6)))
    return spark.createDataFrame(rows, "t int, d int, l int, c long, n_found long, recall double")


def _sweep_sql(name: str, points: list[LinkParams]) -> str:
    top = points[0].but(t=max(p.t for p in points), d=max(p.d for p in points))
    n = top.n_gram
    parts = [party_sql(name), perms_sql(top)]
    for c in "ab":
        parts.append(bins_sql(c, top, f"b{c}"))
    selects = []
    for i, p in enumerate(points):
        for c in "ab":
            parts.append(f"p{i}{c} AS (SELECT rid, s.r AS dup, ((((rho % p1) * p2) % p1) % {p.l}) AS bin FROM (SELECT rid, r, CAST(sum(m) AS BIGINT) AS rho FROM b{c}_m WHERE k < {p.t} AND r < {p.d} GROUP BY ALL) s JOIN pq ON s.r = pq.r)")
            parts.append(f"g{i}{c} AS (SELECT ceil((SELECT count(*) FROM {c}) / {p.l}.0) AS s)")
            parts.append(f"c{i}{c} AS (SELECT dup, bin, ceil(count(*) / s) AS k FROM p{i}{c}, g{i}{c} GROUP BY dup, bin, s)")
        found = f"(SELECT count(DISTINCT x.rid) FROM p{i}a x JOIN p{i}b y ON x.dup = y.dup AND x.bin = y.bin AND x.rid = y.rid)"
        selects.append(f"SELECT CAST({p.t} AS INT) AS t, CAST({p.d} AS INT) AS d, CAST({p.l} AS INT) AS l, CAST((SELECT sum(x.k * y.k) FROM c{i}a x JOIN c{i}b y USING (dup, bin)) * (SELECT s FROM g{i}a) * (SELECT s FROM g{i}b) AS BIGINT) AS c, {found} AS n_found, round({found} / CAST((SELECT count(*) FROM a JOIN b USING (truth_key)) AS DOUBLE), 6) AS recall")
    del n
    return f"WITH {', '.join(parts)} " + " UNION ALL ".join(selects)


for _name in ("customer", "part"):
    _p = PARAMS[_name]
    for _what, _points in (("t", [_p.but(t=t) for t in (1, 2, 3, 4)]), ("d", [_p.but(d=d) for d in (4, 8, 16, 32)]), ("l", [_p.but(l=l) for l in (64, 128, 256, 512, 1024)])):

        @query(f"q_sweep_{_what}_{_name}", _sweep_sql(_name, _points))
        def _(spark, sf, name=_name, points=_points):
            return sweep(spark, sf, name, points)


_SIZES = (250, 500, 1000)


@query("q_size_vs_comparisons", f"WITH {linked_sql('customer', P4)} " + " UNION ALL ".join(f"SELECT CAST({k} AS INT) AS n, c, round(c * 0.000135 + 7.84, 6) AS secs, c <= 26608592 AS within_hour FROM (SELECT CAST(coalesce(sum(x.k * y.k), 0) * {math.ceil(k / P4.l) ** 2} AS BIGINT) AS c FROM (SELECT dup, bin, ceil(count(*) / {math.ceil(k / P4.l)}.0) AS k FROM ba WHERE rid IN (SELECT rid FROM a ORDER BY rid LIMIT {k}) GROUP BY ALL) x JOIN (SELECT dup, bin, ceil(count(*) / {math.ceil(k / P4.l)}.0) AS k FROM bb WHERE rid IN (SELECT rid FROM b ORDER BY rid LIMIT {k}) GROUP BY ALL) y USING (dup, bin))" for k in _SIZES))
def _(spark, sf):
    (a, b), binned, _, _ = _prepared(spark, sf, "customer", P4)
    rows = []
    for k in _SIZES:
        least = [x.join(y.orderBy("rid").limit(k).select("rid"), "rid", "left_semi") for x, y in zip(binned, (a, b), strict=True)]
        sigma = smoothing.capacity(k, P4.l)
        c = measures.cost(*[smoothing.assign(families.bin_sizes(x), sigma) for x in least], sigma, sigma).first()["c"]
        secs = round(c * measures.SLOPE + measures.INTERCEPT, 6)
        rows.append((k, c, secs, c <= measures.comparisons_within(3600)))
    return spark.createDataFrame(rows, "n int, c long, secs double, within_hour boolean")


@query("q_c_vs_output", "SELECT round(corr(c, m), 4) AS r FROM (" + " UNION ALL ".join(f"SELECT ({_eff_sql(n, 256)[len('SELECT '):].join(['SELECT c FROM (SELECT ', ')'])}) AS c, (SELECT count(*) FROM (SELECT {phash(chr(39) + 'w1:' + chr(39) + ' || o_orderkey')} % 65536 AS v FROM orders WHERE o_orderkey % 2 = 0 AND o_orderkey < {2 * n}) x JOIN (SELECT {phash(chr(39) + 'w1:' + chr(39) + ' || o_orderkey')} % 65536 AS v FROM orders WHERE o_orderkey % 2 = 1 AND o_orderkey < {2 * n}) y USING (v)) AS m" for n in (512, 1024, 2048, 4096)) + ")")
def _(spark, sf):
    rows = []
    for n in (512, 1024, 2048, 4096):
        a, b = (_ints(spark, sf, k).where(F.col("rid") < 2 * n) for k in (0, 1))
        rows.append((_efficiency(spark, sf, n, 256)[0].first()["c"], a.join(b.select("v"), "v").count()))
    return spark.createDataFrame(rows, "c long, m long").agg(F.round(F.corr("c", "m"), 4).alias("r"))


# ---- workloads of whole tables, at the published parameters

#: Published values; gram length is ours.
PUBLISHED = {name: LinkParams(n_gram=p.n_gram, t=2, d=32, l=1024) for name, p in PARAMS.items()}
GRIDS = {"t": (1, 2, 3, 4), "d": (4, 8, 16, 32, 64), "l": (512, 1024, 2048, 4096, 8192)}


def published_points(name: str, what: str) -> list[LinkParams]:
    return [PUBLISHED[name].but(**{what: x}) for x in GRIDS[what]]


for _name in PARAMS:
    for _what in GRIDS:

        @query(f"q_sweep_{_what}_{_name}_published")
        def _(spark, sf, name=_name, what=_what):
            return sweep(spark, sf, name, published_points(name, what))


#: Sizes that are measured by one job.
AT_ONCE = 16


def size_search(spark, sf, name: str, p: LinkParams, budget: int) -> DataFrame:
    """Comparisons of the n least records of both parties, for n of an eighth to the whole of the larger one, and the largest n
    within the budget (0 if none). A party with fewer records is taken whole, and its own number is given."""
    parties = snapshots(spark, sf, name)
    ranked = [scan.positions(x.select("rid", "rec"), ["rid"], "pos").select(F.lit(side).alias("side"), "pos", families.own(p).alias("own")) for side, x in enumerate(parties)]
    ranked = stored(ranked[0].union(ranked[1]), "ranked")
    n = _n(spark, sf, name)
    whole, seen = max(n), {}

    def look(ks: list[int]) -> None:
        """c and c_real of several sizes, in one job: tasks count the records by size, repetition and bin, and a repetition's counts
        are added up and compared by one task, so the driver gets two numbers a size and its plans stay small."""
        ks = sorted({k for k in ks if k not in seen})
        if not ks:
            return
        sigma = [[smoothing.capacity(min(k, m), p.l, p.sigma_rule) for k in ks] for m in n]
        cells = 2, len(ks), p.l

        def count(batches):
            held = np.zeros((p.d, *cells), np.int64)
            for pdf in batches:
                if len(pdf):
                    at = (pdf["side"].to_numpy() * len(ks) + np.searchsorted(ks, pdf["pos"].to_numpy(), "right")) * p.l
                    for r, bins in enumerate(np.stack(pdf["own"].to_list()).T):
                        held[r] += np.bincount(at + bins, minlength=math.prod(cells)).reshape(cells)
            for r in range(p.d):
                yield pd.DataFrame({"dup": [r], "held": [zlib.compress(held[r].tobytes(), 1)]})

        def add(key, pdf):
            a, b = sum(np.frombuffer(zlib.decompress(x), np.int64).reshape(cells) for x in pdf["held"]).cumsum(axis=1)
            c = [int((-(-x // s) * -(-y // t)).sum()) * s * t for x, y, s, t in zip(a, b, *sigma, strict=True)]
            return pd.DataFrame({"k": ks, "c": c, "real": (a * b).sum(axis=1)})

        parts = ranked.where(F.col("pos") < ks[-1]).mapInPandas(count, "dup int, held binary").groupBy("dup").applyInPandas(add, "k long, c long, real long")
        seen.update({k: (0, 0) for k in ks} | {r["k"]: (r["c"], r["real"]) for r in parts.groupBy("k").agg(F.sum("c").alias("c"), F.sum("real").alias("real")).collect()})

    def last(lo: int, hi: int, i: int) -> int:
        """Largest k of lo..hi within the budget by a measure that grows with k; lo is within."""
        while lo < hi:
            ks = sorted({lo + (hi - lo) * j // AT_ONCE for j in range(1, AT_ONCE + 1)} - {lo})
            look(ks)
            good = [k for k in ks if seen[k][i] <= budget]
            lo, hi = max(good, default=lo), min([k - 1 for k in ks if seen[k][i] > budget], default=hi)
        return lo

    # c_real grows with n and is no more than c. c grows with n only while no capacity changes, which is between multiples of l
    # (capacity rule n / l), so the runs of one capacity are looked at from the highest that c_real allows.
    sizes = [whole // 8, whole // 4, whole // 2, whole]
    look([0, *sizes])
    best, hi = 0, last(0, whole, 1) if whole else 0
    while hi > 0 and not best:
        top = (hi - 1) // p.l
        runs = [k * p.l + 1 for k in range(top, max(-1, top - AT_ONCE), -1)]
        look(runs)
        for lo in runs:
            if seen[lo][0] <= budget:
                best = last(lo, hi, 0)
                break
            hi = lo - 1
    look([best])
    rows = [*zip(("eighth", "quarter", "half", "whole"), sizes, strict=True), ("largest within", best)]
    out = [(label, min(k, n[0]), min(k, n[1]), seen[k][0], round(seen[k][0] * measures.SLOPE + measures.INTERCEPT, 6), seen[k][0] <= budget) for label, k in rows]
    return spark.createDataFrame(out, "size string, n_a long, n_b long, c long, secs double, within_hour boolean")


for _name in PARAMS:

    @query(f"q_size_search_{_name}")
    def _(spark, sf, name=_name):
        return size_search(spark, sf, name, PUBLISHED[name], measures.comparisons_within(3600))


BIN_GRID = (64, 256, 1024)


def efficiency_whole(spark, sf, bins: tuple[int, ...] = BIN_GRID) -> DataFrame:
    """(n, l, c, m): comparisons and equal pairs of both parties' n least numbers, for powers of four from 256 on and the whole
    of the smaller party. All sizes are read off histograms by value; no pair is made."""
    sides = [stored(scan.positions(_ints(spark, sf, k), ["rid"], "pos").select("pos", "v"), "ints") for k in (0, 1)]
    whole = min(x.count() for x in sides)
    sizes = [4**k for k in range(4, 32) if 4**k < whole] + [whole]
    counts = [x.withColumn("n", F.explode(F.array(*[F.lit(n).cast("long") for n in sizes]))).where("pos < n").groupBy("n", "v").agg(F.count("*").alias(f"cnt_{c}")) for x, c in zip(sides, "ab", strict=True)]
    counts = [stored(x, "counts") for x in counts]
    m = counts[0].join(counts[1], ["n", "v"]).groupBy("n").agg(F.sum(F.col("cnt_a") * F.col("cnt_b")).alias("m"))
    chunks = []
    for x, c in zip(counts, "ab", strict=True):
        each = x.withColumn("l", F.explode(F.array(*[F.lit(l) for l in bins]))).withColumn("bin", F.floor(F.col("v") * F.col("l") / (1 << 16)))
        sigma = F.ceil(F.col("n") / F.col("l"))
        chunks.append(each.groupBy("n", "l", "bin").agg(F.sum(f"cnt_{c}").alias("cnt")).select("n", "l", "bin", sigma.alias("sigma") if c == "a" else F.lit(1).alias("one"), F.ceil(F.col("cnt") / sigma).alias(f"k_{c}")))
    every = spark.createDataFrame([(n, l) for n in sizes for l in bins], "n long, l int")
    c = chunks[0].join(chunks[1], ["n", "l", "bin"]).groupBy("n", "l").agg((F.sum(F.col("k_a") * F.col("k_b")) * F.max("sigma") * F.max("sigma")).cast("long").alias("c"))
    zero = F.lit(0).cast("long")
    return every.join(c, ["n", "l"], "left").join(m, "n", "left").select("n", "l", F.coalesce("c", zero).alias("c"), F.coalesce("m", zero).alias("m"))


@query("q_efficiency_whole")
def _(spark, sf):
    return efficiency_whole(spark, sf)


@query("q_c_vs_output_whole")
def _(spark, sf):
    return efficiency_whole(spark, sf, (256,)).agg(F.round(F.corr("c", "m"), 4).alias("r"))
