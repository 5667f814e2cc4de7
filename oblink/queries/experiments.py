"""Runs that are measured, the scheme comparison with seconds, and workloads that need a truth of their own."""

from __future__ import annotations

import math
import time
import zlib
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from oblink.functions import grams
from oblink.operators import baselines, binjoin, compare, families, scan, smoothing
from oblink.plans import linkage, measures, views
from oblink.plans.params import LinkParams
from oblink.queries.base import bins_sql, linked_sql, party_sql, phash, query, smoothed_sql
from oblink.queries.core import P2, P4, _ints, _prepared
from oblink.queries.measured import DELTA, EPSILON, _candidates, _n
from oblink.sources.tables import snapshots, stored, table

# ---- time of a run


def measured_run(spark: SparkSession, run: Callable[[], int]) -> tuple[int, float, float]:
    """What the run returns, its seconds, and the CPU seconds of its tasks (Python workers are not in them)."""
    store, jvm = spark.sparkContext._jsc.sc().statusStore(), spark.sparkContext._jvm

    def stages() -> dict[tuple[int, int], int]:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        got = store.stageList(jvm.java.util.ArrayList(), False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
        return {(x.stageId(), x.attemptId()): x.executorCpuTime() for x in (got.apply(i) for i in range(got.size()))}

    before, began = stages(), time.perf_counter()
    out = run()
    secs = time.perf_counter() - began
    cpu = sum(v for k, v in stages().items() if k not in before)
    return out, round(secs, 3), round(cpu / 1e9, 3)


def numbers_run(spark: SparkSession, sf: str, n: int, l: int, how: str) -> Callable[[], int]:
    """Bin join and comparison of both parties' n least numbers, as a secure run makes them: all slots, pads too, of joined bins
    meet, and each such pair is compared. Returns the number of comparisons."""
    p = LinkParams(t=1, d=1, l=l)
    sigma, sides = smoothing.capacity(n, l), [stored(_ints(spark, sf, k).where(F.col("rid") < 2 * n), "ints") for k in (0, 1)]
    bins, slots = [], []
    for k, x in enumerate(sides):
        binned = families.IntervalFamily(l).bins(x)
        own = stored(smoothing.bins_of(binned, n, p, k), "bins")
        full = smoothing.pad(smoothing.slots_of(binned, own, sigma, p.seed, "two_level"), own, sigma).join(x.select("rid", "v"), "rid", "left")
        # A pad's number is in no record's domain, and in no other party's.
        slots.append(stored(full.select("dup", "sbin", F.coalesce("v", F.lit(-1 - k)).alias("v")), "slots"))
        bins.append(own)

    def run() -> int:
        pairs = binjoin.fast_join(*bins) if how == "plain" else binjoin.oblivious_join(*bins, how)
        a, b = (s.select("dup", F.col("sbin").alias(f"sbin_{c}"), F.col("v").alias(f"v_{c}")) for s, c in zip(slots, "ab", strict=True))
        met = pairs.join(a, ["dup", "sbin_a"]).join(b, ["dup", "sbin_b"])
        return met.agg(F.count("*").alias("c"), F.count_if(F.col("v_a") == F.col("v_b")).alias("m")).first()["c"]

    return run


#: Sizes and bins of the measured line, and the variants of the join: with linear scans, the baseline, and with merged ones.
LINE = [(1024, 64), (4096, 64), (4096, 16), (16384, 64), (16384, 16), (65536, 64)]
VARIANTS = [("serial", 1024, 256), ("block_merge", 1024, 256), ("two_level", 1024, 256), ("window", 1024, 256), ("plain", 1024, 256)]


def measured_line(spark: SparkSession, sf: str, points: list[tuple[int, int]], how: str = "window") -> DataFrame:
    rows = []
    for n, l in points:
        c, secs, cpu = measured_run(spark, numbers_run(spark, sf, n, l, how))
        rows.append((n, l, c, secs, cpu))
    return spark.createDataFrame(rows, "n int, l int, c long, secs double, cpu_secs double")


def _line_sql(n: int, l: int) -> str:
    v = phash("'w1:' || o_orderkey") + " % 65536"
    s = f"ceil({n} / {l}.0)"
    side = lambda k: f"SELECT bin, CAST(ceil(count(*) / {s}) AS BIGINT) AS k FROM (SELECT CAST(floor(({v}) * {l} / 65536) AS INT) AS bin FROM orders WHERE o_orderkey % 2 = {k} AND o_orderkey < {2 * n}) GROUP BY bin"
    return f"SELECT CAST({n} AS INT) AS n, CAST({l} AS INT) AS l, CAST(coalesce(sum(x.k * y.k), 0) * {s} * {s} AS BIGINT) AS c FROM ({side(0)}) x JOIN ({side(1)}) y USING (bin)"


@query("q_measured_comparisons", " UNION ALL ".join(_line_sql(n, l) for n, l in LINE))
def _(spark, sf):
    """c of each run of the measured line, by counting what the runs compare."""
    return measured_line(spark, sf, LINE).select("n", "l", "c")


@query("q_measured_line")
def _(spark, sf):
    """The same with seconds and CPU seconds."""
    return measured_line(spark, sf, LINE)


def fitted(line: DataFrame) -> DataFrame:
    """Straight lines through measured seconds, by c."""
    return line.where(F.col("c") > 0).agg(*[F.round(f(s, "c"), d).alias(f"{k}_{w}") for s, w in (("secs", "wall"), ("cpu_secs", "cpu")) for k, f, d in (("slope", F.regr_slope, 10), ("intercept", F.regr_intercept, 3), ("r2", F.regr_r2, 4))])


@query("q_measured_fit")
def _(spark, sf):
    return fitted(measured_line(spark, sf, LINE[:1] + LINE))  # the first run compiles


@query("q_measured_scans")
def _(spark, sf):
    """Seconds of the join by kind of scan, beside the rounds that it would take between two hosts."""
    rows = []
    for how, n, l in VARIANTS:
        c, secs, cpu = measured_run(spark, numbers_run(spark, sf, n, l, how))
        rows.append((how, c, secs, cpu, measures.rounds(4 * l, "serial" if how == "serial" else "parallel")))
    return spark.createDataFrame(rows, "scan string, c long, secs double, cpu_secs double, rounds long")


_JOINED = f"WITH {smoothed_sql('customer', P2)} SELECT sa.dup, sa.tag, sa.sbin AS sbin_a, sb.sbin AS sbin_b FROM sa JOIN sb ON sa.dup = sb.dup AND sa.tag = sb.tag"


@query("q_linear_scan_join", _JOINED)
def _(spark, sf):
    """The oblivious join with the baseline's linear scan."""
    return binjoin.oblivious_join(*_prepared(spark, sf, "customer", P2)[2], "serial")


# ---- schemes


@query("q_scheme_seconds")
def _(spark, sf):
    """Each scheme run to its matches, with the comparisons that a secure run of it would make, seconds and recall. Edit distance
    decides. Seconds are those of plans that leave out pairs of texts that can't be near; c counts them all, and so does
    model_secs. Noisy padding finds what plain blocking does and compares more."""
    a, b = (stored(x, "party") for x in snapshots(spark, sf, "customer"))
    n, truth, match = _n(spark, sf), stored(baselines.exact_truth(a, b), "truth"), compare.edit(3)
    p = P4
    _, binned, bins, sigma = _prepared(spark, sf, "customer", p)
    noisy = [baselines.dp_padding(families.bin_sizes(x), p.d, p.l, EPSILON, DELTA, p.seed, k) for k, x in enumerate(binned)]
    c_noisy = noisy[0].join(noisy[1].withColumnRenamed("padded", "other"), ["dup", "bin"]).agg(F.sum(F.col("padded") * F.col("other"))).first()[0]
    keys = [F.reverse("rec"), F.col("rec")]

    def compared(pairs: DataFrame) -> DataFrame:
        return compare.compare(pairs, a, b, match)

    schemes = [
        ("all pairs", n[0] * n[1], lambda: baselines.all_pairs(a, b, match)),
        ("plain blocking", families.bin_sizes(binned[0]).join(families.bin_sizes(binned[1]).withColumnRenamed("cnt", "other"), ["dup", "bin"]).agg(F.sum(F.col("cnt") * F.col("other"))).first()[0], lambda: linkage.link_plain(a, b, p, match)),
        ("noisy padding", c_noisy, lambda: linkage.link_plain(a, b, p, match)),
        ("sorted neighbourhood, 1 pass", baselines.neighbourhood_comparisons(*n, 10), lambda: compared(baselines.sorted_passes(a, b, 10, keys[:1]))),
        ("sorted neighbourhood, 2 passes", baselines.neighbourhood_comparisons(*n, 10, 2), lambda: compared(baselines.sorted_passes(a, b, 10, keys))),
        ("smoothed blocking", measures.cost(*bins, *sigma).first()["c"], lambda: linkage.link(a, b, p, match).matches),
        ("smoothed blocking, oblivious join", measures.cost(*bins, *sigma).first()["c"], lambda: linkage.link(a, b, p.but(join="oblivious"), match, "two_level").matches),
    ]
    rows = []
    for name, c, run in schemes:
        out: list[DataFrame] = []
        found, secs, cpu = measured_run(spark, lambda run=run, out=out: (out.append(stored(run(), "matches")), out[0].count())[1])
        rows.append((name, int(c), found, secs, cpu, round(c * measures.SLOPE + measures.INTERCEPT, 1), measures.recall(truth, out[0]).first()["recall"]))
    return spark.createDataFrame(rows, "scheme string, c long, n_found long, secs double, cpu_secs double, model_secs double, recall double")


_NEAR = "abs(x.pos - y.pos) <= 10"
_PASSES = f"""WITH {party_sql('customer')},
u AS (SELECT 0 AS k, rid, reverse(rec) AS s, 1 AS tid FROM a UNION ALL SELECT 0, rid, reverse(rec), 2 FROM b UNION ALL SELECT 1, rid, rec, 1 FROM a UNION ALL SELECT 1, rid, rec, 2 FROM b),
n AS (SELECT *, row_number() OVER (PARTITION BY k ORDER BY s, tid, rid) - 1 AS pos FROM u)
SELECT DISTINCT x.rid AS rid_a, y.rid AS rid_b FROM n x JOIN n y ON x.k = y.k AND x.tid = 1 AND y.tid = 2 AND {_NEAR}"""


@query("q_sorted_passes", _PASSES)
def _(spark, sf):
    return baselines.sorted_passes(*snapshots(spark, sf, "customer"), 10, [F.reverse("rec"), F.col("rec")])


_SAME = "b2 AS (SELECT rid, truth_key, 'x' AS rec FROM b)"
_W = 10


@query("q_leaks_only_size", f"""WITH {linked_sql('customer', P2)}, {_SAME}, {bins_sql('b2', P2, 'bc')},
n AS (SELECT (SELECT count(*) FROM a) AS na, (SELECT count(*) FROM b) AS nb),
g AS (SELECT dup, bin, count(*) AS k FROM ba GROUP BY ALL), h AS (SELECT dup, bin, count(*) AS k FROM bb GROUP BY ALL), i AS (SELECT dup, bin, count(*) AS k FROM bc GROUP BY ALL),
s AS (SELECT ceil(na / {P2.l}.0) AS sa, ceil(nb / {P2.l}.0) AS sb FROM n),
r AS (SELECT 'all pairs' AS scheme, na * nb AS c, na * nb AS other FROM n
UNION ALL SELECT 'worst-case padding', {P2.d * P2.l} * na * nb, {P2.d * P2.l} * na * nb FROM n
UNION ALL SELECT 'sorted neighbourhood', (na + nb) * {_W} - {_W * (_W + 1) // 2}, (na + nb) * {_W} - {_W * (_W + 1) // 2} FROM n
UNION ALL SELECT 'plain blocking', (SELECT sum(g.k * h.k) FROM g JOIN h USING (dup, bin)), (SELECT coalesce(sum(g.k * i.k), 0) FROM g JOIN i USING (dup, bin))
UNION ALL SELECT 'smoothed blocking', (SELECT sum(ceil(g.k / sa) * ceil(h.k / sb)) * max(sa) * max(sb) FROM g JOIN h USING (dup, bin), s), (SELECT coalesce(sum(ceil(g.k / sa) * ceil(i.k / sb)) * max(sa) * max(sb), 0) FROM g JOIN i USING (dup, bin), s))
SELECT scheme, CAST(c AS BIGINT) AS c, CAST(other AS BIGINT) AS other, c = other AS only_size FROM r""")
def _(spark, sf):
    """Comparisons with a party and with another one of its size whose records are all alike: equal for schemes whose number
    of comparisons shows nothing but sizes."""
    a, b = (stored(x, "party") for x in snapshots(spark, sf, "customer"))
    runs = [(a, b), (a, b.withColumn("rec", F.lit("x")))]

    def counted(x: DataFrame, y: DataFrame) -> int:
        sizes = [families.bin_sizes(families.block(z, P2)) for z in (x, y)]
        return sizes[0].join(sizes[1].withColumnRenamed("cnt", "other"), ["dup", "bin"]).agg(F.coalesce(F.sum(F.col("cnt") * F.col("other")), F.lit(0))).first()[0]

    def smoothed(x: DataFrame, y: DataFrame) -> int:
        sigma = [smoothing.capacity(z.count(), P2.l) for z in (x, y)]
        return measures.cost(*[smoothing.assign(families.bin_sizes(families.block(z, P2)), s) for z, s in zip((x, y), sigma, strict=True)], *sigma).first()["c"]

    schemes: dict[str, Callable[[DataFrame, DataFrame], int]] = {
        "all pairs": lambda x, y: x.count() * y.count(),
        "worst-case padding": lambda x, y: baselines.worst_case_comparisons(x.count(), y.count(), P2.d, P2.l),
        "sorted neighbourhood": lambda x, y: baselines.neighbourhood_comparisons(x.count(), y.count(), _W),
        "plain blocking": counted,
        "smoothed blocking": smoothed,
    }
    rows = [(name, int(c(*runs[0])), int(c(*runs[1])), views.leaks_only_size(c, runs)) for name, c in schemes.items()]
    return spark.createDataFrame(rows, "scheme string, c long, other long, only_size boolean")


@query("q_bin_percentiles", f"WITH {smoothed_sql('customer', P4)}, x AS (SELECT 'before' AS stage, cnt AS n FROM sa_n UNION ALL SELECT 'after', real_cnt + pad_cnt FROM sa) SELECT stage, s.s AS share, round(quantile_cont(n, s.s), 6) AS size FROM x, (VALUES (CAST(0.5 AS DOUBLE)), (CAST(0.9 AS DOUBLE)), (CAST(0.99 AS DOUBLE))) s(s) GROUP BY stage, s.s".replace("round(quantile_cont(n, s.s), 6)", "round(CASE s.s WHEN 0.5 THEN quantile_cont(n, 0.5) WHEN 0.9 THEN quantile_cont(n, 0.9) ELSE quantile_cont(n, 0.99) END, 6)"))
def _(spark, sf):
    _, binned, bins, _ = _prepared(spark, sf, "customer", P4)
    before = measures.bin_percentiles(families.bin_sizes(binned[0]), "cnt").select(F.lit("before").alias("stage"), "*")
    return before.union(measures.bin_percentiles(bins[0].withColumn("n", F.col("real_cnt") + F.col("pad_cnt")), "n").select(F.lit("after"), "*"))


# ---- vectors

_VECTORS = "v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS x FROM embeddings)"
_COS = "list_dot_product(a.x, b.x) / sqrt(list_dot_product(a.x, a.x) * list_dot_product(b.x, b.x))"


def _vectors(spark, sf, parity: int) -> DataFrame:
    e = table(spark, sf, "embeddings").where(F.col("vec_id") % 2 == parity)
    return e.select(F.col("vec_id").alias("rid"), F.col("embedding").alias("vec"), F.col("label"))


@query("q_match_cosine", f"WITH {_VECTORS} SELECT a.vec_id AS rid_a, b.vec_id AS rid_b FROM v a JOIN v b ON a.label = b.label AND a.vec_id % 2 = 0 AND b.vec_id % 2 = 1 WHERE {_COS} >= 0.3")
def _(spark, sf):
    return compare.near_vectors(_vectors(spark, sf, 0), _vectors(spark, sf, 1), 0.3)


def vector_recall(spark, sf, tau: float = 0.3, points: tuple[tuple[int, int], ...] = ((2, 4), (4, 8), (8, 8), (8, 32))) -> DataFrame:
    """(t, d, c, n_true, n_found, recall): pairs of near vectors that share a bin of the hyperplane family, and how many are compared
    for it."""
    a, b = (stored(_vectors(spark, sf, k), "vectors") for k in (0, 1))
    truth, out = stored(compare.near_vectors(a, b, tau), "truth"), None
    for t, d in points:
        binned = [stored(families.HyperplaneFamily(t, d, 64).bins(x), "binned") for x in (a, b)]
        sizes = [families.bin_sizes(x) for x in binned]
        c = sizes[0].join(sizes[1].withColumnRenamed("cnt", "other"), ["dup", "bin"]).agg(F.coalesce(F.sum(F.col("cnt") * F.col("other")), F.lit(0)).alias("c"))
        own = truth.join(binned[0].withColumnRenamed("rid", "rid_a"), "rid_a").join(binned[1].withColumnRenamed("rid", "rid_b"), ["rid_b", "dup", "bin"])
        r = measures.recall(truth, own).crossJoin(c).select(F.lit(t).alias("t"), F.lit(d).alias("d"), "c", "n_true", "n_found", "recall")  # one row each
        out = r if out is None else out.union(r)
    return out


@query("q_vector_recall")
def _(spark, sf):
    return vector_recall(spark, sf)


# ---- whole texts


def _word_grams(text: Column, n: int) -> Column:
    """Hashes of the distinct runs of n words, in order; none of a text without words."""
    words = F.filter(F.split(text, r"\s+"), lambda x: x != "")

    def runs(w: Column) -> Column:
        every = F.transform(F.sequence(F.lit(1), F.greatest(F.size(w) - n + 1, F.lit(1))), lambda i: F.xxhash64(F.array_join(F.slice(w, i, F.lit(n)), " ")))
        return F.when(F.size(w) > 0, F.sort_array(F.array_distinct(every))).otherwise(F.array().cast("array<bigint>"))

    return F.transform(F.array(words), runs)[0]  # a lambda's argument is computed once, an inlined column once a run


#: Counts that order grams are held in so many places, whatever the input; two grams in one place only share their rank.
PLACES, BLOCKS = 1 << 20, 64


def _gram_counts(sets: DataFrame) -> np.ndarray:
    """Number of rows of (g) that hold a gram of each place, summed by blocks of places."""

    def count(batches):
        held = np.zeros(PLACES, np.int64)
        for pdf in batches:
            if len(pdf):
                held += np.bincount(np.concatenate(pdf["g"].to_list()).astype(np.int64) & (PLACES - 1), minlength=PLACES)
        yield pd.DataFrame({"blk": range(BLOCKS), "held": [zlib.compress(x.tobytes(), 1) for x in held.reshape(BLOCKS, -1)]})

    def add(key, pdf):
        total = sum(np.frombuffer(zlib.decompress(x), np.int64) for x in pdf["held"])
        return pd.DataFrame({"blk": [key[0]], "held": [zlib.compress(np.minimum(total, (1 << 31) - 1).astype(np.int32).tobytes())]})

    blocks = sets.mapInPandas(count, "blk int, held binary").groupBy("blk").applyInPandas(add, "blk int, held binary").collect()
    out = np.zeros((BLOCKS, PLACES // BLOCKS), np.int32)
    for r in blocks:
        out[r["blk"]] = np.frombuffer(zlib.decompress(r["held"]), np.int32)
    return out.reshape(-1)


def near_sets(sets: DataFrame, tau: float) -> DataFrame:
    """(cls_x, n_x, cls_y, n_y) of the unlike sets (cls, n, g; repeats allowed) whose Jaccard similarity is at least tau, each
    pair once. Both sets have tau of the larger one's grams in common, so they share one of the n - tau n + 1 that come first in
    any one order; with the rarest first, a gram that many sets hold brings few of them together."""
    sets = sets.where("n > 0")
    rank = sets.sparkSession.sparkContext.broadcast(_gram_counts(sets.select("g")))

    def first(batches):
        for pdf in batches:
            heads = []
            for g in pdf["g"]:
                g = np.asarray(g, np.int64)
                heads.append(g[np.lexsort((g, rank.value[g & (PLACES - 1)]))[: len(g) - math.ceil(tau * len(g) - 1e-9) + 1]])
            sizes = [len(x) for x in heads]
            yield pd.DataFrame({"cls": np.repeat(pdf["cls"].to_numpy(), sizes), "n": np.repeat(pdf["n"].to_numpy(), sizes), "g": np.concatenate(heads) if heads else np.zeros(0, np.int64)})

    held = sets.select("cls", "n", "g").mapInPandas(first, "cls long, n int, g long").groupBy("g").agg(F.collect_set(F.struct("cls", "n")).alias("held"))
    each = held.where(F.size("held") > 1).select(F.explode("held").alias("x"), "held")
    later = F.filter("held", lambda y: (F.col("x") < y) & (y["n"] >= tau * F.col("x.n")) & (F.col("x.n") >= tau * y["n"]))
    met = each.select("x", F.explode(later).alias("y")).select(F.col("x.cls").alias("cls_x"), F.col("x.n").alias("n_x"), F.col("y.cls").alias("cls_y"), F.col("y.n").alias("n_y"))
    met = stored(met.distinct(), "met")
    needed = stored(met.selectExpr("cls_x AS cls", "n_x AS n").union(met.selectExpr("cls_y", "n_y")).distinct(), "needed")
    few = needed.count() <= 200_000
    whole = sets.join(F.broadcast(needed) if few else needed, ["cls", "n"], "left_semi").dropDuplicates(["cls", "n"])
    x, y = (whole.select(F.col("cls").alias(f"cls_{c}"), F.col("n").alias(f"n_{c}"), F.col("g").alias(f"g_{c}")) for c in "xy")
    common = F.size(F.array_intersect("g_x", "g_y"))
    alike = common >= tau * (F.col("n_x") + F.col("n_y") - common)
    return met.join(x, ["cls_x", "n_x"]).join(y, ["cls_y", "n_y"]).where(alike).select("cls_x", "n_x", "cls_y", "n_y")


def text_recall(spark, sf, tau: float = 0.7, points: tuple[tuple[int, int], ...] = ((1, 8), (2, 8))) -> DataFrame:
    """(t, d, c, n_true, n_found, recall) of linking whole texts: the truth is the Jaccard similarity of their word grams;
    blocking is by character grams of the whole text, in batches. All points read the minima of the longest one. Texts with equal
    grams are one class, and pairs are counted by the classes' sizes."""
    docs = table(spark, sf, "documents").where(F.col("text").isNotNull()).select((F.col("doc_id") % 2).cast("int").alias("side"), "text").where("side in (0, 1)")
    top_t, top_d, seed = max(t for t, _ in points), max(d for _, d in points), LinkParams().seed
    made = docs.select("side", _word_grams(F.col("text"), 5).alias("g"), grams.signatures(F.col("text"), 5, top_t, top_d, seed).alias("sig"))
    own = [grams.bins_of_signature(F.col("sig"), t, d, 1024, seed, top_t).alias(f"own{k}") for k, (t, d) in enumerate(points)]
    owns = [f"own{k}" for k in range(len(points))]
    sets = stored(made.select("side", "g", F.size("g").alias("n"), F.xxhash64("g").alias("cls"), *own), "grams")
    alike = sets.groupBy("cls", "n", *owns).agg(*[F.count_if(F.col("side") == k).alias(f"cnt_{c}") for k, c in enumerate("ab")])
    alike = stored(alike, "alike")
    near = stored(near_sets(sets, tau), "near")
    both = near.selectExpr("cls_x AS cls_a", "n_x AS n_a", "cls_y AS cls_b", "n_y AS n_b")
    pairs = both.union(near.selectExpr("cls_y", "n_y", "cls_x", "n_x")).union(alike.where("n > 0").selectExpr("cls", "n", "cls", "n").distinct())
    for c in "ab":
        of = alike.where(f"cnt_{c} > 0").select(F.col("cls").alias(f"cls_{c}"), F.col("n").alias(f"n_{c}"), f"cnt_{c}", *[F.col(o).alias(f"{o}_{c}") for o in owns])
        pairs = pairs.join(of, [f"cls_{c}", f"n_{c}"])
    zero, size = F.lit(0).cast("long"), F.col("cnt_a") * F.col("cnt_b")
    shared = [F.exists(F.zip_with(f"{o}_a", f"{o}_b", lambda x, y: x == y), lambda same: same) for o in owns]
    counted = stored(pairs.agg(F.coalesce(F.sum(size), zero).alias("n_true"), *[F.coalesce(F.sum(F.when(s, size)), zero).alias(f"found{k}") for k, s in enumerate(shared)]), "counted")
    out = None
    for k, (t, d) in enumerate(points):
        sizes = alike.select("cnt_a", "cnt_b", F.posexplode(f"own{k}").alias("dup", "bin")).groupBy("dup", "bin").agg(F.sum("cnt_a").alias("a"), F.sum("cnt_b").alias("b"))
        c = sizes.agg(F.coalesce(F.sum(F.col("a") * F.col("b")), zero).alias("c"))
        found = counted.select("n_true", F.col(f"found{k}").alias("n_found"))
        r = found.crossJoin(c).select(F.lit(t).alias("t"), F.lit(d).alias("d"), "c", "n_true", "n_found", F.round(F.try_divide("n_found", "n_true"), 6).alias("recall"))  # one row each
        out = r if out is None else out.union(r)
    return out


@query("q_text_recall")
def _(spark, sf):
    return text_recall(spark, sf)
