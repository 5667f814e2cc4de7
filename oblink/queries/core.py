"""Queries of preparation, smoothing, scans, bin join, comparison and whole linkages."""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


from oblink.functions import grams
from oblink.functions.hashing import phash as phash_col
from oblink.operators import binjoin, compare, families, scan, smoothing
from oblink.plans import linkage
from oblink.plans.params import LinkParams
from oblink.queries.base import PARAMS, bins_sql, linked_sql, party_sql, perms_sql, phash, query, smoothed_sql
from oblink.sources.tables import SNAPSHOTS, least_keys, snapshots, stamp, stored, table

P = PARAMS["customer"]
P4, P2 = P.but(d=4), P.but(d=2)


def _prepared(spark: SparkSession, sf_dir: str, name: str, p: LinkParams):
    """Parties, their bins and smoothed bins, written once per session and shared by the queries, as long as the table's
    files stay as they are. prepared.cache_clear() forgets them."""
    return prepared(spark, sf_dir, name, p, stamp(spark, f"{sf_dir}/{SNAPSHOTS[name][0]}.parquet"))


@lru_cache(maxsize=32)
def prepared(spark: SparkSession, sf_dir: str, name: str, p: LinkParams, _: tuple[int, int]):
    a, b = snapshots(spark, sf_dir, name)
    binned = [stored(families.block(x, p), "binned") for x in (a, b)]
    n = [x.count() for x in (a, b)]
    bins = [stored(smoothing.bins_of(x, k, p, side), "bins") for side, (x, k) in enumerate(zip(binned, n, strict=True))]
    sigma = [smoothing.capacity(k, p.l, p.sigma_rule) for k in n]
    return (a, b), binned, bins, sigma


def _slots(spark: SparkSession, sf_dir: str, name: str, p: LinkParams) -> list[DataFrame]:
    _, binned, bins, sigma = _prepared(spark, sf_dir, name, p)
    return [smoothing.slots_of(x, y, s, p.seed, "two_level") for x, y, s in zip(binned, bins, sigma, strict=True)]


# ---- preparation


@query("q_record_string", f"WITH {party_sql('customer')} SELECT 'a' AS party, rid, rec FROM a UNION ALL SELECT 'b', rid, rec FROM b")
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    return a.select(F.lit("a").alias("party"), "rid", "rec").union(b.select(F.lit("b"), "rid", "rec"))


@query("q_least_keys", "SELECT p_partkey, p_name FROM part WHERE p_partkey IS NOT NULL ORDER BY p_partkey LIMIT 500")
def _(spark, sf):
    return least_keys(table(spark, sf, "part"), "p_partkey", 500).select("p_partkey", "p_name")


@query("q_ngrams", f"WITH {party_sql('customer')} SELECT DISTINCT rid, substr(rec, i, 2) AS gram FROM (SELECT rid, rec, unnest(range(1, greatest(length(rec), 2))) AS i FROM a)")
def _(spark, sf):
    return snapshots(spark, sf, "customer")[0].select("rid", F.explode(grams.ngrams(F.col("rec"), 2)).alias("gram"))


@query(
    "q_word_shingles",
    r"""WITH w AS (SELECT doc_id, list_filter(string_split_regex(text, '\s+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT doc_id, unnest(CASE WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS g FROM w)
SELECT doc_id, count(DISTINCT g) AS n FROM s GROUP BY doc_id""",
)
def _(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.size(grams.shingles(F.col("text"), 5)).cast("long").alias("n"))


@query("q_minhash", f"WITH {party_sql('customer')}, {perms_sql(P2)}, {bins_sql('a', P2, 'ba')} SELECT rid, CAST(r * 2 + k AS INT) AS i, m FROM ba_m")
def _(spark, sf):
    sig = grams.signatures_sql(F.col("rec"), 2, 2, 2, P.seed)
    return snapshots(spark, sf, "customer")[0].select("rid", F.posexplode(sig).alias("i", "m"))


@query("q_lsh_bins", f"WITH {linked_sql('customer', P)} SELECT 'a' AS party, * FROM ba UNION ALL SELECT 'b', * FROM bb")
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    return families.block(a, P).select(F.lit("a").alias("party"), "*").union(families.block(b, P).select(F.lit("b"), "*"))


@query("q_lsh_bins_part", f"WITH {linked_sql('part', PARAMS['part'].but(d=4))} SELECT rid, dup, bin FROM bb")
def _(spark, sf):
    return families.block(snapshots(spark, sf, "part")[1], PARAMS["part"].but(d=4))


@query("q_block_once", f"WITH {party_sql('customer')}, {perms_sql(P.but(d=1))}, {bins_sql('a', P.but(d=1), 'ba')} SELECT rid, bin FROM ba")
def _(spark, sf):
    return families.block_once(snapshots(spark, sf, "customer")[0], P)


@query("q_block_d", f"WITH {party_sql('customer')}, {perms_sql(P4)}, {bins_sql('a', P4, 'ba')} SELECT rid, dup, bin FROM ba")
def _(spark, sf):
    return families.block(snapshots(spark, sf, "customer")[0], P4, mode="sql")


@query("q_bin_sizes", f"WITH {linked_sql('customer', P)} SELECT dup, bin, count(*) AS cnt FROM ba GROUP BY ALL")
def _(spark, sf):
    return families.bin_sizes(_prepared(spark, sf, "customer", P)[1][0])


def _ints(spark, sf, parity: int) -> DataFrame:
    keys = table(spark, sf, "orders").where(F.col("o_orderkey") % 2 == parity)
    return keys.select(F.col("o_orderkey").alias("rid"), (phash_col(F.lit("w1:"), F.col("o_orderkey")) % 65536).alias("v"))


@query("q_interval_bins", f"SELECT o_orderkey AS rid, 0 AS dup, CAST(floor(({phash(chr(39) + 'w1:' + chr(39) + ' || o_orderkey')} % 65536) * 256 / 65536) AS INT) AS bin FROM orders WHERE o_orderkey % 2 = 0")
def _(spark, sf):
    return families.IntervalFamily(256).bins(_ints(spark, sf, 0))


_bits = families.BitSampleFamily(4, 3)


@query(
    "q_bitsample_bins",
    "WITH v AS (SELECT o_orderkey AS rid, " + phash("'h:' || o_orderkey") + " AS v FROM orders) " + " UNION ALL ".join(f"SELECT rid, {r} AS dup, CAST({' + '.join(f'((v >> {b}) & 1) * {1 << k}' for k, b in enumerate(row))} AS INT) AS bin FROM v" for r, row in enumerate(_bits.bits())),
)
def _(spark, sf):
    return _bits.bins(table(spark, sf, "orders").select(F.col("o_orderkey").alias("rid"), phash_col(F.lit("h:"), F.col("o_orderkey")).alias("v")))


@query("q_hyperplane_bins")
def _(spark, sf):
    return families.HyperplaneFamily(4, 8, 64).bins(table(spark, sf, "embeddings").select(F.col("vec_id").alias("rid"), F.col("embedding").alias("vec")))


# ---- smoothing


@query("q_capacity", f"WITH {party_sql('customer')} SELECT party, n, CAST(ceil(n / {P.l}.0) AS BIGINT) AS sigma, CAST(ceil(n / {2 * P.l}.0) AS BIGINT) AS sigma_half FROM (SELECT 'a' AS party, count(*) AS n FROM a UNION ALL SELECT 'b', count(*) FROM b)")
def _(spark, sf):
    rows = [(k, x.count()) for k, x in zip("ab", snapshots(spark, sf, "customer"), strict=True)]
    return spark.createDataFrame([(k, n, smoothing.capacity(n, P.l), smoothing.capacity(n, P.l, "n_over_2l")) for k, n in rows], "party string, n long, sigma long, sigma_half long")


@query("q_bin_rank", f"WITH {smoothed_sql('customer', P4)} SELECT rid, dup, bin, CAST(rank AS INT) AS rank FROM sa_r")
def _(spark, sf):
    return smoothing.rank_in_bin(_prepared(spark, sf, "customer", P4)[1][0], P.seed, "two_level").select("rid", "dup", "bin", F.col("rank").cast("int").alias("rank"))


@query("q_split_bins", f"WITH {smoothed_sql('customer', P4)} SELECT rid, dup, bin, CAST(rank // sigma AS INT) AS chunk, CAST(rank % sigma AS INT) AS slot FROM sa_r, sa_s")
def _(spark, sf):
    _, binned, _, sigma = _prepared(spark, sf, "customer", P4)
    return smoothing.split(smoothing.rank_in_bin(binned[0], P.seed), sigma[0]).select("rid", "dup", "bin", "chunk", "slot")


@query("q_smoothed_bins", f"WITH {smoothed_sql('customer', P)} SELECT dup, sbin, tag, chunk, real_cnt FROM sa_k")
def _(spark, sf):
    _, binned, _, sigma = _prepared(spark, sf, "customer", P)
    return smoothing.assign(families.bin_sizes(binned[0]), sigma[0])


@query("q_complete_bins", f"WITH {smoothed_sql('customer', P)} SELECT 'a' AS party, dup, sbin, tag, real_cnt, pad_cnt FROM sa UNION ALL SELECT 'b', dup, sbin, tag, real_cnt, pad_cnt FROM sb")
def _(spark, sf):
    bins = _prepared(spark, sf, "customer", P)[2]
    a, b = (x.select(F.lit(c).alias("party"), "dup", "sbin", "tag", "real_cnt", "pad_cnt") for x, c in zip(bins, "ab", strict=True))
    return a.union(b)


_PADDED = f"""WITH {smoothed_sql('customer', P2)},
p AS (SELECT dup, sbin, tag, slot, rid, false AS is_pad FROM sb_slots UNION ALL SELECT dup, sbin, tag, CAST(unnest(range(real_cnt, real_cnt + pad_cnt)) AS INT), NULL, true FROM sb)"""


@query("q_padded_slots", _PADDED + " SELECT * FROM p")
def _(spark, sf):
    _, _, bins, sigma = _prepared(spark, sf, "customer", P2)
    return smoothing.pad(_slots(spark, sf, "customer", P2)[1], bins[1], sigma[1]).select("dup", "sbin", "tag", "slot", "rid", "is_pad")


_slot_hash = phash(f"'{P.seed}|slot|' || dup || '|' || sbin || '|' || slot")


@query("q_shuffled_slots", _PADDED + f" SELECT dup, sbin, rid, is_pad, CAST(row_number() OVER (PARTITION BY dup, sbin ORDER BY {_slot_hash}, slot) - 1 AS INT) AS place FROM p")
def _(spark, sf):
    _, _, bins, sigma = _prepared(spark, sf, "customer", P2)
    every = smoothing.pad(_slots(spark, sf, "customer", P2)[1], bins[1], sigma[1])
    return smoothing.shuffle(every, P.seed).select("dup", "sbin", "rid", "is_pad", F.col("place").cast("int").alias("place"))


_bin_hash = phash(f"'{P.seed}|bin|0|' || dup || '|' || sbin")


@query("q_published_bins", f"WITH {smoothed_sql('customer', P2)} SELECT dup, sbin, CAST(row_number() OVER (PARTITION BY dup ORDER BY {_bin_hash}, sbin) - 1 AS INT) AS pub FROM sa")
def _(spark, sf):
    return smoothing.published(_prepared(spark, sf, "customer", P2)[2][0], P.seed, 0).select("dup", "sbin", F.col("pub").cast("int").alias("pub"))


# ---- scans

_COMBINED = f"WITH {smoothed_sql('customer', P2)}, c AS (SELECT dup, tag, 1 AS tid, sbin FROM sa UNION ALL SELECT dup, tag, 2, sbin FROM sb)"
_RUNNING = _COMBINED + " SELECT dup, tag, tid, sbin, count(*) FILTER (tid = 1) OVER w AS a1, count(*) FILTER (tid = 2) OVER w AS a2 FROM c WINDOW w AS (PARTITION BY dup, tag ORDER BY tid, sbin ROWS UNBOUNDED PRECEDING)"


def _combined(spark, sf) -> DataFrame:
    return binjoin.combine(*_prepared(spark, sf, "customer", P2)[2])


@query("q_combined_bins", _COMBINED + " SELECT * FROM c")
def _(spark, sf):
    return _combined(spark, sf)


@query("q_group_dims_window", _RUNNING)
def _(spark, sf):
    return scan.window(_combined(spark, sf), ["dup", "tag"], ["tid", "sbin"])


@query("q_parallel_scan", _RUNNING)
def _(spark, sf):
    return scan.block_merge(_combined(spark, sf), ["dup", "tag"], binjoin.ORDER).select("dup", "tag", "tid", "sbin", "a1", "a2")


@query("q_two_level_scan", _RUNNING)
def _(spark, sf):
    return scan.two_level(_combined(spark, sf), ["dup", "tag"], binjoin.ORDER)


@query("q_group_dims", _COMBINED + " SELECT dup, tag, tid, sbin, count(*) FILTER (tid = 1) OVER w AS a1, count(*) FILTER (tid = 2) OVER w AS a2 FROM c WINDOW w AS (PARTITION BY dup, tag)")
def _(spark, sf):
    return binjoin.group_dims(_combined(spark, sf), "agg").select("dup", "tag", "tid", "sbin", "a1", "a2")


@query("q_fill_down", "SELECT event_id, last_value(x IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS filled FROM (SELECT event_id, user_id, CASE WHEN event_type = 'click' THEN event_id END AS x FROM events)")
def _(spark, sf):
    e = table(spark, sf, "events").select("event_id", "user_id", F.when(F.col("event_type") == "click", F.col("event_id")).alias("filled"))
    return scan.fill_down(e, "filled", ["user_id"], ["event_id"]).select("event_id", "filled")


# ---- bin join

_DIMS = _COMBINED + """, n AS (SELECT dup, tag, count(*) FILTER (tid = 1) AS a1, count(*) FILTER (tid = 2) AS a2 FROM c GROUP BY ALL),
live AS (SELECT * FROM n WHERE a1 > 0 AND a2 > 0),
g AS (SELECT *, CAST(sum(a1 * a2) OVER (ORDER BY dup, tag) - a1 * a2 AS BIGINT) AS g FROM live),
k AS (SELECT c.*, a1, a2, g, row_number() OVER (PARTITION BY c.dup, c.tag, c.tid ORDER BY sbin) - 1 AS k FROM c JOIN g ON c.dup = g.dup AND c.tag = g.tag),
t AS (SELECT *, CASE WHEN tid = 1 THEN g + k * a2 ELSE g + k END AS target FROM k)"""


def _targets(spark, sf) -> tuple[DataFrame, int]:
    dims = stored(binjoin.group_dims(_combined(spark, sf)), "dims")
    return stored(binjoin.target_positions(dims), "targets"), binjoin.output_size(dims)


@query("q_join_size", _DIMS + " SELECT CAST(sum(a1 * a2) AS BIGINT) AS beta FROM live")
def _(spark, sf):
    dims = binjoin.group_dims(_combined(spark, sf))
    return dims.where("tid = 1").agg(F.sum("a2").alias("beta"))


@query("q_target_positions", _DIMS + " SELECT dup, tag, tid, sbin, target FROM t")
def _(spark, sf):
    return _targets(spark, sf)[0].select("dup", "tag", "tid", "sbin", "target")


@query("q_distribute_hops", _DIMS + " SELECT dup, tag, sbin, target AS pos FROM t WHERE tid = 1")
def _(spark, sf):
    targets, beta = _targets(spark, sf)
    return binjoin.distribute(binjoin.starts(targets, 1), beta).select("dup", "tag", "sbin", "pos")


@query("q_expand", _DIMS + " SELECT dup, tag, sbin, unnest(range(target, target + a2)) AS out FROM t WHERE tid = 1")
def _(spark, sf):
    targets, beta = _targets(spark, sf)
    return binjoin.expand(binjoin.distribute(binjoin.starts(targets, 1), beta), beta).select("dup", "tag", "sbin", "out")


@query("q_aligned_pairs", _DIMS + ", e AS (SELECT dup, tag, sbin, a2, g, unnest(range(target, target + a2)) AS out FROM t WHERE tid = 1) SELECT e.dup, e.tag, e.sbin AS sbin_a, t.sbin AS sbin_b, e.out FROM e JOIN t ON t.tid = 2 AND t.dup = e.dup AND t.tag = e.tag AND t.k = (e.out - e.g) % e.a2")
def _(spark, sf):
    targets, beta = _targets(spark, sf)
    left = binjoin.distribute(binjoin.starts(targets, 1), beta, "direct")
    return binjoin.align(binjoin.expand(left, beta, "explode"), targets)


_PAIRS2 = f"WITH {smoothed_sql('customer', P2)}, pairs AS (SELECT sa.dup, sa.tag, sa.sbin AS sbin_a, sb.sbin AS sbin_b FROM sa JOIN sb ON sa.dup = sb.dup AND sa.tag = sb.tag)"


@query("q_oblivious_bin_join", _PAIRS2 + " SELECT * FROM pairs")
def _(spark, sf):
    return binjoin.oblivious_join(*_prepared(spark, sf, "customer", P2)[2])


@query("q_bin_join", f"WITH {smoothed_sql('customer', P)} SELECT sa.dup, sa.tag, sa.sbin AS sbin_a, sb.sbin AS sbin_b FROM sa JOIN sb ON sa.dup = sb.dup AND sa.tag = sb.tag")
def _(spark, sf):
    return binjoin.fast_join(*_prepared(spark, sf, "customer", P)[2])


@query("q_bin_join_per_rep", _PAIRS2 + " SELECT * FROM pairs")
def _(spark, sf):
    return binjoin.per_repetition(*_prepared(spark, sf, "customer", P2)[2], 2)


@query("q_pair_order", _PAIRS2 + f" SELECT dup, sbin_a, sbin_b, CAST(row_number() OVER (PARTITION BY dup ORDER BY {phash(chr(39) + P.seed + '|pair|' + chr(39) + ' || dup || ' + chr(39) + '|' + chr(39) + ' || sbin_a || ' + chr(39) + '|' + chr(39) + ' || sbin_b')}, sbin_a, sbin_b) - 1 AS INT) AS ord FROM pairs")
def _(spark, sf):
    pairs = binjoin.fast_join(*_prepared(spark, sf, "customer", P2)[2])
    return binjoin.shuffle_pairs(pairs, P.seed).select("dup", "sbin_a", "sbin_b", F.col("ord").cast("int").alias("ord"))


@query("q_one_to_one_bins", f"WITH {linked_sql('customer', P)}, x AS (SELECT dup, bin, count(*) AS cnt FROM ba GROUP BY ALL), y AS (SELECT dup, bin, count(*) AS cnt FROM bb GROUP BY ALL) SELECT x.dup, x.bin, x.cnt AS cnt_a, y.cnt AS cnt_b FROM x JOIN y ON x.dup = y.dup AND x.bin = y.bin")
def _(spark, sf):
    return binjoin.one_to_one(*[families.bin_sizes(x) for x in _prepared(spark, sf, "customer", P)[1]])


@query("q_shared_pad_tags", f"WITH {smoothed_sql('customer', P2)}, xa AS (SELECT dup, CASE WHEN tag < 0 THEN -(CAST(sbin AS BIGINT) + 1) ELSE tag END AS tag FROM sa), xb AS (SELECT dup, CASE WHEN tag < 0 THEN -(CAST(sbin AS BIGINT) + 1) ELSE tag END AS tag FROM sb) SELECT count(*) AS bin_pairs, count(*) FILTER (xa.tag < 0) AS pad_pairs FROM xa JOIN xb ON xa.dup = xb.dup AND xa.tag = xb.tag")
def _(spark, sf):
    _, binned, _, _ = _prepared(spark, sf, "customer", P2)
    n = [x.count() for x in snapshots(spark, sf, "customer")]
    bins = [smoothing.bins_of(x, k, P2.but(pad_tags="shared"), side) for side, (x, k) in enumerate(zip(binned, n, strict=True))]
    return binjoin.fast_join(*bins).agg(F.count("*").alias("bin_pairs"), F.count_if(F.col("tag") < 0).alias("pad_pairs"))


# ---- comparison

_CAND = f"WITH {linked_sql('customer', P4)}, cand AS (SELECT DISTINCT x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin), both_ AS (SELECT rid_a, rid_b, a.rec AS rec_a, b.rec AS rec_b, a.truth_key AS ka, b.truth_key AS kb FROM cand JOIN a ON a.rid = rid_a JOIN b ON b.rid = rid_b)"


def _pairs(spark, sf, p: LinkParams = P4, name: str = "customer") -> DataFrame:
    bins = _prepared(spark, sf, name, p)[2]
    return compare.slot_pairs(binjoin.fast_join(*bins).where("tag >= 0"), *_slots(spark, sf, name, p))


def _matched(spark, sf, matcher, p: LinkParams = P4, name: str = "customer") -> DataFrame:
    """Matches inside joined bins. What the matcher needs to be equal joins together with the bin, whose records are those of the
    smoothed bins with its tag, or alone where it leaves hardly more than the matches."""
    a, b = snapshots(spark, sf, name)
    if matcher.alone:
        return compare.matched_alone(a, b, matcher, families.own(p))
    if matcher.keys or matcher.near or matcher.grams:
        return compare.matched(*_prepared(spark, sf, name, p)[1], a, b, matcher)
    return compare.compare(_pairs(spark, sf, p, name), a, b, matcher)


@query("q_pairs_in_bins", f"WITH {linked_sql('customer', P4)} SELECT x.dup, x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin")
def _(spark, sf):
    return _pairs(spark, sf)


@query("q_match_exact", _CAND + " SELECT rid_a, rid_b FROM both_ WHERE rec_a = rec_b")
def _(spark, sf):
    return _matched(spark, sf, compare.exact())


@query("q_match_truth", _CAND + " SELECT rid_a, rid_b FROM both_ WHERE ka = kb")
def _(spark, sf):
    return _matched(spark, sf, compare.truth())


@query("q_match_edit", _CAND + " SELECT rid_a, rid_b FROM both_ WHERE levenshtein(rec_a, rec_b) < 3")
def _(spark, sf):
    return _matched(spark, sf, compare.edit(3))


@query("q_match_jaccard", _CAND + """, ga AS (SELECT rid, list_distinct(list_transform(range(1, greatest(length(rec), 2)), lambda i: substr(rec, i, 2))) AS g FROM a), gb AS (SELECT rid, list_distinct(list_transform(range(1, greatest(length(rec), 2)), lambda i: substr(rec, i, 2))) AS g FROM b)
SELECT rid_a, rid_b FROM (SELECT rid_a, rid_b, len(list_intersect(ga.g, gb.g)) AS i, len(ga.g) + len(gb.g) AS t FROM cand JOIN ga ON ga.rid = rid_a JOIN gb ON gb.rid = rid_b) WHERE i >= 0.7 * (t - i)""")
def _(spark, sf):
    return _matched(spark, sf, compare.jaccard(0.7))


@query("q_match_soundex")
def _(spark, sf):
    return _matched(spark, sf, compare.soundex())


@query("q_matches", _CAND + " SELECT DISTINCT rid_a, rid_b FROM both_ WHERE ka = kb")
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    return linkage.link_plain(a, b, P4, compare.truth())


@query("q_first_common_pairs", _CAND + " SELECT rid_a, rid_b FROM cand")
def _(spark, sf):
    return compare.first_common(*_prepared(spark, sf, "customer", P4)[1])


@query("q_reveal_a", _CAND + " SELECT rid, truth_key, rec FROM a WHERE rid IN (SELECT rid_a FROM both_ WHERE rec_a = rec_b)")
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    return compare.revealed(a, b, compare.exact())


@query("q_reveal_b", _CAND + " SELECT rid, truth_key, rec FROM b WHERE rid IN (SELECT rid_b FROM both_ WHERE rec_a = rec_b)")
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    return compare.revealed(b, a, compare.exact())


@query("q_pad_matches_none", f"WITH {smoothed_sql('customer', P2)} SELECT CAST((SELECT sum(pad_cnt) FROM sa) AS BIGINT) AS pads_a, CAST((SELECT sum(pad_cnt) FROM sb) AS BIGINT) AS pads_b, (SELECT count(*) FROM a) AS records, CAST(0 AS BIGINT) AS matches")
def _(spark, sf):
    (a, _), _, bins, sigma = _prepared(spark, sf, "customer", P2)
    pads = [smoothing.pad(s, x, k).where("is_pad").withColumn("rec", smoothing.sentinel(side)).select("rec") for side, (s, x, k) in enumerate(zip(_slots(spark, sf, "customer", P2), bins, sigma, strict=True))]
    """All pads of one party, and its records, against all pads of the other, by their text."""
    met = pads[0].union(a.select("rec")).join(pads[1], "rec").agg(F.count("*").alias("matches"))
    counts = [x.agg(F.count("*").alias(f"pads_{c}")) for x, c in zip(pads, "ab", strict=True)]
    return counts[0].crossJoin(counts[1]).crossJoin(a.agg(F.count("*").alias("records"))).crossJoin(met)  # one row each


# ---- whole linkages


@query("q_link_customer", f"WITH {linked_sql('customer', P)} SELECT DISTINCT x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin JOIN a ON a.rid = x.rid JOIN b ON b.rid = y.rid WHERE a.truth_key = b.truth_key")
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    return linkage.link(a, b, P, compare.truth()).matches


@query("q_link_oblivious", f"WITH {linked_sql('customer', P2)} SELECT DISTINCT x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin JOIN a ON a.rid = x.rid JOIN b ON b.rid = y.rid WHERE levenshtein(a.rec, b.rec) < 3")
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    return linkage.link(a, b, P2.but(join="oblivious"), compare.edit(3), "two_level").matches


@query("q_link_part", f"WITH {linked_sql('part', PARAMS['part'])} SELECT DISTINCT x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin AND x.rid = y.rid")
def _(spark, sf):
    a, b = snapshots(spark, sf, "part")
    return linkage.link(a, b, PARAMS["part"], compare.truth()).matches


PD = LinkParams(n_gram=5, t=2, d=4, l=1024)


def _documents(spark, sf, parity: int) -> DataFrame:
    d = table(spark, sf, "documents").where(F.col("doc_id") % 2 == parity)
    return d.select(F.col("doc_id").alias("rid"), F.col("text").alias("rec"))


@query("q_link_documents", "SELECT a.doc_id AS rid_a, b.doc_id AS rid_b FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id % 2 = 0 AND b.doc_id % 2 = 1")
def _(spark, sf):
    """Whole texts: equal ones share every bin."""
    return linkage.link_equal(_documents(spark, sf, 0), _documents(spark, sf, 1))


@query("q_link_benchmark", "SELECT DISTINCT d.doc_id, b.item_id FROM documents d JOIN benchmark b ON position(b.text IN d.text) > 0")
def _(spark, sf):
    return contained(table(spark, sf, "documents"), table(spark, sf, "benchmark"))


def contained(documents: DataFrame, items: DataFrame, words: int = 4) -> DataFrame:
    """(doc_id, item_id) where the item's text stands in the document's. An item's inner words are whole words of such a
    document, so one with `words` of them in a row is looked for by those; a shorter item has no run that must be there whole, and
    goes past all texts (few such items make sense; they are the nested loop that the question is)."""
    bench = items.select("item_id", F.col("text").alias("item")).where("item is not null")
    inner = F.split("item", " ")
    long = F.size(inner) >= words + 2
    keys = bench.where(long).withColumn("head", F.array_join(F.slice(inner, 2, words), " "))

    def runs(w):
        return F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.size(w) - words + 1, F.lit(1))), lambda i: F.array_join(F.slice(w, i, F.lit(words)), " ")))

    texts = documents.select("doc_id", "text")
    heads = texts.select("doc_id", F.explode(F.transform(F.array(F.split("text", " ")), runs)[0]).alias("head"))
    # Ids and heads meet first; the size of the items' table decides how, and texts are fetched for what met.
    met = heads.join(keys.select("head", "item_id"), "head").select("doc_id", "item_id").distinct()
    found = met.join(texts, "doc_id").join(bench, "item_id").where(F.contains("text", "item")).select("doc_id", "item_id")
    short = stored(bench.where(~long), "short")
    if not short.isEmpty():
        found = found.union(texts.join(short, F.contains("text", "item")).select("doc_id", "item_id"))
    return found.distinct()


PT = LinkParams(n_gram=3, t=2, d=4, l=128)
_TITLES = ", ".join(f"{c} AS (SELECT page_id AS rid, lower(regexp_extract(html, '<title>(.*?)</title>', 1)) AS rec FROM pages WHERE page_id % 2 = {k})" for k, c in enumerate("ab"))


@query("q_link_pages", f"WITH {_TITLES}, {perms_sql(PT)}, {bins_sql('a', PT, 'ba')}, {bins_sql('b', PT, 'bb')} SELECT DISTINCT x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin")
def _(spark, sf):
    titles = table(spark, sf, "pages").select(F.col("page_id").alias("rid"), F.lower(F.regexp_extract("html", "<title>(.*?)</title>", 1)).alias("rec"))
    return linkage.link_plain(titles.where("rid % 2 = 0"), titles.where("rid % 2 = 1"), PT, compare.custom((), lambda: F.lit(True)))


@query("q_dedupe_documents", "SELECT a.doc_id AS rid_a, b.doc_id AS rid_b FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id < b.doc_id")
def _(spark, sf):
    """Whole texts: equal ones share every bin."""
    return linkage.dedupe_equal(table(spark, sf, "documents").select(F.col("doc_id").alias("rid"), F.col("text").alias("rec")))


def turn_id(conv: Column, turn: Column) -> Column:
    """One long for each turn: conv * 1000 + turn below turn 1000, negative numbers from there on. What fits in neither is an
    error, so no two turns share an id."""
    short = (turn >= 0) & (turn < 1000)
    long_ = (turn < 1 << 32) & (conv < 1 << 30)
    return F.when(conv.isNull() | turn.isNull(), F.lit(None)).when((conv < 0) | (turn < 0), F.raise_error(F.lit("negative conversation or turn"))).when(short, conv.cast("long") * 1000 + turn).when(long_, -1 - (conv.cast("long") * (1 << 32) + turn)).otherwise(F.raise_error(F.lit("conversation and turn are too large for an id")))


_TURNS = "t AS (SELECT CASE WHEN turn < 1000 THEN conv_id * 1000 + turn ELSE -1 - (conv_id * 4294967296 + turn) END AS rid, text FROM conversations)"


@query("q_dedupe_conversations", f"WITH {_TURNS} SELECT a.rid AS rid_a, b.rid AS rid_b FROM t a JOIN t b ON a.text = b.text AND a.rid < b.rid")
def _(spark, sf):
    """Pairs of equal turns; the given tables have none, so q_turn_clusters beside it has a row for each turn."""
    return linkage.dedupe_equal(table(spark, sf, "conversations").select(turn_id(F.col("conv_id"), F.col("turn")).alias("rid"), F.col("text").alias("rec")))


@query("q_turn_clusters", f"WITH {_TURNS} SELECT rid, min(rid) OVER (PARTITION BY text) AS cluster FROM t")
def _(spark, sf):
    turns = table(spark, sf, "conversations").select(turn_id(F.col("conv_id"), F.col("turn")).alias("rid"), F.col("text").alias("rec"))
    # Pairs with the least turn of each text only: a popular text grows by its rows, not by their square.
    same = linkage.equal_texts(turns.select(F.lit(0).alias("side"), "rid", "rec"))
    found = linkage.clusters(same.select(F.col("cls.rid").alias("rid_a"), F.col("rid").alias("rid_b")))
    return turns.select("rid").join(found, "rid", "left").select("rid", F.coalesce("cluster", "rid").alias("cluster"))


@query("q_clusters", "SELECT doc_id AS rid, min(doc_id) OVER (PARTITION BY text) AS cluster FROM documents QUALIFY count(*) OVER (PARTITION BY text) > 1")
def _(spark, sf):
    d = table(spark, sf, "documents").select(F.col("doc_id").alias("rid"), F.md5("text").alias("h"))
    first = d.groupBy("h").agg(F.min("rid").alias("rid_a"))
    return linkage.clusters(d.withColumnRenamed("rid", "rid_b").join(first, "h").where("rid_a < rid_b").select("rid_a", "rid_b"))


#: The worked example's records, smoothed bins and tags.
EXAMPLE = {"a": [(1, 1, "Airplane"), (2, 1, "Cat"), (3, 2, "Dog"), (4, 3, None)], "b": [(1, 1, "Bird"), (2, 1, "Aeroplane"), (3, 2, "Car"), (4, 4, None)]}


@query("q_worked_example", "WITH a(sbin, tag, rec) AS (VALUES " + ", ".join(f"({s}, {t}, {'NULL' if r is None else chr(39) + r + chr(39)})" for s, t, r in EXAMPLE["a"]) + "), b(sbin, tag, rec) AS (VALUES " + ", ".join(f"({s}, {t}, {'NULL' if r is None else chr(39) + r + chr(39)})" for s, t, r in EXAMPLE["b"]) + ") SELECT a.sbin AS sbin_a, b.sbin AS sbin_b, coalesce(levenshtein(lower(a.rec), lower(b.rec)) < 3, false) AS is_match FROM a JOIN b ON a.tag = b.tag")
def _(spark, sf):
    a, b = (spark.createDataFrame(EXAMPLE[c], "sbin int, tag int, rec string") for c in "ab")
    pairs = a.select("tag", F.col("sbin").alias("sbin_a"), F.col("rec").alias("rec_a")).join(b.select("tag", F.col("sbin").alias("sbin_b"), F.col("rec").alias("rec_b")), "tag")
    near = F.coalesce(F.levenshtein(F.lower("rec_a"), F.lower("rec_b")) < 3, F.lit(False))
    return pairs.select("sbin_a", "sbin_b", near.alias("is_match"))


