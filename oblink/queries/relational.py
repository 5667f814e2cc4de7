"""Queries of the surrounding relational, SQL and streaming surface."""

from __future__ import annotations

from pyspark.sql import functions as F


from oblink.functions.grams import ngrams
from oblink.operators import compare, relops, smoothing
from oblink.plans import sqlfront
from oblink.queries.base import linked_sql, query
from oblink.queries.core import P2
from oblink.sources.tables import new_folder, snapshots, stored, table
from oblink.streaming import streams


def sql_query(name: str, text: str, oracle: str | None = None):
    """A query that is one SQL statement in both engines."""

    @query(name, oracle or text)
    def _(spark, sf):
        for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
            table(spark, sf, t).createOrReplaceTempView(t)
        return spark.sql(text)


def t(spark, sf, *names):
    return [table(spark, sf, n) for n in names] if len(names) > 1 else table(spark, sf, names[0])


@query("q_scan_pruned", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 400000 AND o_orderstatus = 'F'")
def _(spark, sf):
    return t(spark, sf, "orders").where("o_totalprice > 400000 AND o_orderstatus = 'F'").select("o_orderkey", "o_totalprice")


@query("q_scan_partitioned", "SELECT c_custkey, c_nationkey FROM customer WHERE c_mktsegment = 'BUILDING'")
def _(spark, sf):
    path = new_folder(spark, "part")
    t(spark, sf, "customer").write.partitionBy("c_mktsegment").parquet(path)
    return spark.read.parquet(path).where("c_mktsegment = 'BUILDING'").select("c_custkey", "c_nationkey")


@query("q_filter_project", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'mid' ELSE 'large' END AS kind, round(p_retailprice * 2, 2) AS twice FROM part WHERE p_name LIKE '%ring%'")
def _(spark, sf):
    kind = F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "mid").otherwise("large")
    return t(spark, sf, "part").where(F.col("p_name").like("%ring%")).select("p_partkey", kind.alias("kind"), F.round(F.col("p_retailprice") * 2, 2).alias("twice"))


@query("q_predicates", "SELECT c_custkey FROM customer WHERE c_nationkey IN (1, 2, 3) AND c_acctbal BETWEEN 0 AND 5000 AND regexp_matches(c_name, '[05]$') AND c_mktsegment IS NOT DISTINCT FROM 'MACHINERY'")
def _(spark, sf):
    c = t(spark, sf, "customer")
    return c.where(F.col("c_nationkey").isin(1, 2, 3) & F.col("c_acctbal").between(0, 5000) & F.col("c_name").rlike("[05]$") & F.col("c_mktsegment").eqNullSafe("MACHINERY")).select("c_custkey")


@query("q_hash_sample", "SELECT o_orderkey FROM orders WHERE CAST('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 7) AS BIGINT) % 20 = 0")
def _(spark, sf):
    from oblink.functions.hashing import phash

    return t(spark, sf, "orders").where(phash(F.col("o_orderkey")) % 20 == 0).select("o_orderkey")


for _name, _how, _sql in (
    ("q_join_inner", "inner", "SELECT c_custkey, o_orderkey FROM customer JOIN orders ON c_custkey = o_custkey"),
    ("q_join_left", "left", "SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey"),
    ("q_join_right", "right", "SELECT c_custkey, o_orderkey FROM customer RIGHT JOIN orders ON c_custkey = o_custkey"),
    ("q_join_full", "full", "SELECT c_custkey, o_orderkey FROM customer FULL JOIN orders ON c_custkey = o_custkey"),
    ("q_semi_join", "left_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')"),
    ("q_anti_join", "left_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')"),
):

    @query(_name, _sql)
    def _(spark, sf, how=_how):
        c, o = t(spark, sf, "customer", "orders")
        c = c.select("c_custkey")
        o = o.where("o_orderstatus = 'F'") if "semi" in how or "anti" in how else o
        return c.join(o.select("o_orderkey", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), how).drop("o_custkey")


for _hint in ("broadcast", "shuffle_hash", "merge"):

    @query(f"q_join_{_hint}", "SELECT s_suppkey, c_custkey FROM supplier JOIN customer ON s_nationkey = c_nationkey AND c_acctbal > 9000")
    def _(spark, sf, hint=_hint):
        """One join by each strategy. A hint for broadcasting is given to a side whose bytes are known to be few."""
        s, c = t(spark, sf, "supplier", "customer")
        s = s.select("s_suppkey", "s_nationkey")
        if hint == "broadcast" and s.count() * 16 > 64 << 20:
            hint = "shuffle_hash"
        return c.where("c_acctbal > 9000").join(s.hint(hint), F.col("s_nationkey") == F.col("c_nationkey")).select("s_suppkey", "c_custkey")


sql_query("q_star_join", "SELECT r_name, n_name, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
sql_query("q_theta_join", "SELECT a.s_suppkey AS x, b.s_suppkey AS y FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal")


@query("q_band_join", "SELECT a.s_suppkey AS x, b.s_suppkey AS y FROM (SELECT s_suppkey, CAST(floor(s_acctbal) AS BIGINT) AS v FROM supplier) a JOIN (SELECT s_suppkey, CAST(floor(s_acctbal) AS BIGINT) AS v FROM supplier) b ON abs(a.v - b.v) <= 50")
def _(spark, sf):
    s = t(spark, sf, "supplier").select("s_suppkey", F.floor("s_acctbal").alias("v"))
    return relops.band_join(s.toDF("x", "vx"), s.toDF("y", "vy"), "vx", "vy", 50).select("x", "y")


@query("q_interval_join", "SELECT s_suppkey, event_id FROM (SELECT s_suppkey, s_suppkey * 90 AS lo, s_suppkey * 90 + 100 AS hi FROM supplier) JOIN events ON event_id >= lo AND event_id < hi")
def _(spark, sf):
    spans = t(spark, sf, "supplier").select("s_suppkey", (F.col("s_suppkey") * 90).alias("lo"), (F.col("s_suppkey") * 90 + 100).alias("hi"))
    return relops.interval_join(spans, t(spark, sf, "events").select("event_id"), "lo", "hi", "event_id", 64).select("s_suppkey", "event_id")


@query("q_asof_join", "SELECT e.event_id, c.click_value FROM events e ASOF LEFT JOIN (SELECT user_id, event_id, value AS click_value FROM events WHERE event_type = 'click') c ON e.user_id = c.user_id AND e.event_id >= c.event_id")
def _(spark, sf):
    e = t(spark, sf, "events")
    clicks = e.where("event_type = 'click'").select("user_id", "event_id", F.col("value").alias("click_value"))
    return relops.asof_join(e.select("user_id", "event_id"), clicks, "user_id", "event_id", "click_value").select("event_id", "click_value")


sql_query("q_group_agg", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, max(l_extendedprice) AS top FROM lineitem GROUP BY l_returnflag, l_linestatus")
sql_query("q_distinct_agg", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers, count(*) FILTER (WHERE o_orderstatus = 'F') AS done FROM orders GROUP BY o_orderpriority")
sql_query("q_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
sql_query("q_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
sql_query("q_grouping_sets", "SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
sql_query("q_stats_agg", "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS var, round(corr(l_quantity, l_extendedprice), 6) AS r, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY l_returnflag")
sql_query("q_win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)")
sql_query("q_win_analytic", "SELECT o_orderkey, lag(o_orderkey, 1) OVER w AS prev, lead(o_orderkey, 1) OVER w AS next, first_value(o_orderkey) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
sql_query("q_win_rows", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 4) AS s FROM events")
sql_query("q_win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS n FROM events")
sql_query("q_topk", "SELECT l_orderkey, l_linenumber, l_partkey, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey LIMIT 20")
sql_query("q_topk_group", "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) x WHERE rn <= 3")
sql_query("q_offset", "SELECT c_custkey FROM customer ORDER BY c_acctbal, c_custkey LIMIT 10 OFFSET 25")
sql_query("q_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
sql_query("q_intersect", "SELECT c_custkey AS k FROM customer INTERSECT SELECT o_custkey FROM orders")
sql_query("q_except", "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders WHERE o_orderstatus = 'F'")
sql_query("q_except_all", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
sql_query("q_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 400000)")
sql_query("q_scalar_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > 1.9 * (SELECT avg(o_totalprice) FROM orders)")
sql_query("q_cte", "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS total FROM orders GROUP BY o_custkey) SELECT n_name, count(*) AS n FROM big JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE total > 1000000 GROUP BY n_name")


@query("q_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY o_orderpriority")
def _(spark, sf):
    return t(spark, sf, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0)


@query("q_unpivot", "SELECT p_partkey, 'size' AS what, CAST(p_size AS DOUBLE) AS amount FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
def _(spark, sf):
    p = t(spark, sf, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price"))
    return p.unpivot("p_partkey", ["size", "price"], "what", "amount")


@query("q_approx_distinct")
def _(spark, sf):
    return t(spark, sf, "lineitem").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("orders"), F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


sql_query("q_string_fns", "SELECT c_custkey, lower(c_mktsegment) AS low, trim(concat('  ', c_name, ' ')) AS name, substring(c_name, 10) AS digits, regexp_replace(c_name, '[^0-9]', '') AS num, replace(c_mktsegment, 'E', '3') AS leet, length(c_name) AS len, md5(c_name) AS digest FROM customer", "SELECT c_custkey, lower(c_mktsegment) AS low, trim(concat('  ', c_name, ' ')) AS name, substring(c_name, 10) AS digits, regexp_replace(c_name, '[^0-9]', '', 'g') AS num, replace(c_mktsegment, 'E', '3') AS leet, CAST(length(c_name) AS INT) AS len, md5(c_name) AS digest FROM customer")


@query("q_soundex")
def _(spark, sf):
    return t(spark, sf, "customer").select("c_custkey", F.soundex("c_mktsegment").alias("code"))


sql_query("q_date_fns", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(datediff(CAST(o_orderdate AS DATE), DATE '1992-01-01') AS BIGINT) AS days, CAST(CAST(o_orderdate AS DATE) + INTERVAL 30 DAY AS DATE) AS due FROM orders", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, year(o_orderdate) AS y, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(CAST(o_orderdate AS DATE) + INTERVAL 30 DAY AS DATE) AS due FROM orders")
sql_query("q_math_fns", "SELECT s_suppkey, CAST(ceil(s_acctbal) AS BIGINT) AS up, CAST(floor(s_acctbal) AS BIGINT) AS down, round(sqrt(abs(s_acctbal)), 6) AS root, round(log2(s_suppkey + 1), 6) AS bits, pmod(s_suppkey, 7) AS m, s_suppkey div 7 AS d FROM supplier", "SELECT s_suppkey, CAST(ceil(s_acctbal) AS BIGINT) AS up, CAST(floor(s_acctbal) AS BIGINT) AS down, round(sqrt(abs(s_acctbal)), 6) AS root, round(log2(s_suppkey + 1), 6) AS bits, s_suppkey % 7 AS m, s_suppkey // 7 AS d FROM supplier")
sql_query("q_bit_fns", "SELECT s_suppkey, s_suppkey ^ 21 AS x, s_suppkey & 12 AS a, s_suppkey | 3 AS o, shiftleft(s_suppkey, 2) AS l, bit_count(s_suppkey) AS c FROM supplier", "SELECT s_suppkey, xor(s_suppkey, 21) AS x, s_suppkey & 12 AS a, s_suppkey | 3 AS o, s_suppkey << 2 AS l, CAST(bit_count(s_suppkey) AS INT) AS c FROM supplier")


@query("q_array_fns", "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 4) AS norm FROM embeddings")
def _(spark, sf):
    e = t(spark, sf, "embeddings")
    return e.select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x), 4).alias("norm"))


@query("q_explode", "SELECT item_id, i AS pos, w AS word FROM (SELECT item_id, unnest(string_split(text, ' ')) AS w, unnest(range(len(string_split(text, ' ')))) AS i FROM benchmark)")
def _(spark, sf):
    return t(spark, sf, "benchmark").select("item_id", F.posexplode(F.split("text", " ")).alias("pos", "word"))


@query("q_map_fns", "SELECT n_regionkey, count(*) AS n, min(n_name) AS least FROM nation GROUP BY n_regionkey")
def _(spark, sf):
    m = t(spark, sf, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("n_name", "n_nationkey")))).alias("m"))
    return m.select("n_regionkey", F.size("m").cast("long").alias("n"), F.array_min(F.map_keys("m")).alias("least"))


@query("q_json_fns", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
def _(spark, sf):
    return t(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("q_gram_overlap", "WITH g AS (SELECT DISTINCT s_suppkey, substr(s_name, i, 3) AS g FROM supplier, range(1, 19) t(i) WHERE i <= length(s_name) - 2) SELECT a.s_suppkey AS x, b.s_suppkey AS y, count(*) AS n FROM g a JOIN g b ON a.g = b.g AND a.s_suppkey < b.s_suppkey GROUP BY ALL HAVING count(*) >= 11")
def _(spark, sf):
    g = t(spark, sf, "supplier").select("s_suppkey", F.explode(ngrams(F.col("s_name"), 3)).alias("g"))
    sets = g.distinct().groupBy("s_suppkey").agg(F.sort_array(F.collect_list("g")).alias("own"))
    kinds = stored(relops.overlaps(sets.select("own").distinct(), "own", 11), "overlaps")
    left, right = (sets.toDF(k, f"own_{k}") for k in ("x", "y"))
    return kinds.join(left, "own_x").join(right, "own_y").where("x < y").select("x", "y", "n")


# ---- SQL front door and UDTF

_LINKED = f"WITH {linked_sql('customer', P2)} SELECT DISTINCT x.rid AS rid_a, y.rid AS rid_b FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin JOIN a ON a.rid = x.rid JOIN b ON b.rid = y.rid WHERE a.rec = b.rec"


@query("q_sql_link", _LINKED)
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    a.createOrReplaceTempView("party_a")
    b.createOrReplaceTempView("party_b")
    return spark.sql(sqlfront.link_sql(spark, "party_a", "party_b", P2))


@query("q_udtf_blocks", f"WITH {linked_sql('customer', P2)} SELECT rid, dup, bin FROM ba")
def _(spark, sf):
    snapshots(spark, sf, "customer")[0].createOrReplaceTempView("party_a")
    sqlfront.register(spark)
    return spark.sql(f"SELECT rid, dup, bin FROM party_a, LATERAL obl_blocks(rec, {P2.n_gram}, {P2.t}, {P2.d}, {P2.l}, '{P2.seed}')")


@query("q_sql_bin", f"WITH {linked_sql('customer', P2)} SELECT rid, bin FROM ba WHERE dup = 1")
def _(spark, sf):
    snapshots(spark, sf, "customer")[0].createOrReplaceTempView("party_a")
    sqlfront.register_bin(spark, P2, 1)
    return spark.sql("SELECT rid, obl_bin(rec) AS bin FROM party_a")


# ---- streaming, against the batch result


@query("q_win_tumbling", "SELECT CAST(epoch(time_bucket(INTERVAL 1 DAY, ts)) AS BIGINT) AS start_s, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(spark, sf):
    return streams.windowed(spark, sf, "1 day", None)


@query("q_win_sliding", "SELECT CAST(floor(epoch(ts) / 21600) AS BIGINT) * 21600 - k * 21600 AS start_s, event_type, count(*) AS n FROM events, range(4) t(k) GROUP BY ALL")
def _(spark, sf):
    return streams.windowed(spark, sf, "1 day", "6 hours")


@query("q_win_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start_s, count(*) AS n FROM s GROUP BY user_id, s")
def _(spark, sf):
    return streams.sessions(spark, sf, "30 minutes")


@query("q_stream_link", _LINKED.replace("WHERE a.rec = b.rec", "WHERE a.truth_key = b.truth_key"))
def _(spark, sf):
    a, b = snapshots(spark, sf, "customer")
    return streams.linked(spark, a, b, P2, compare.truth())


@query("q_stream_dedup", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def _(spark, sf):
    return streams.deduplicated(spark, sf)


@query("q_stream_bin_counts", f"WITH {linked_sql('customer', P2)} SELECT dup, bin, count(*) AS cnt FROM ba GROUP BY ALL")
def _(spark, sf):
    return streams.bin_counts(spark, snapshots(spark, sf, "customer")[0], P2)




@query("q_stream_overfull", f"WITH {linked_sql('customer', P2)} SELECT dup, bin FROM ba GROUP BY dup, bin HAVING count(*) > (SELECT ceil(count(*) / {P2.l}.0) FROM a)")
def _(spark, sf):
    a, _ = snapshots(spark, sf, "customer")
    return streams.overfull(spark, a, P2, smoothing.capacity(a.count(), P2.l))


@query("q_stream_late", "WITH e AS (SELECT event_type, epoch(ts) AS s FROM events), m AS (SELECT quantile_cont(s, 0.5) AS mid, max(s) - 3600 AS mark FROM e) SELECT event_type, count(*) FILTER (s >= mid OR floor(s * 1000) >= floor(mark * 1000)) AS on_time, count(*) FILTER (s < mid AND floor(s * 1000) < floor(mark * 1000)) AS late FROM e, m GROUP BY event_type")
def _(spark, sf):
    return streams.lateness(spark, sf)


@query("q_stream_stream_link", f"WITH {linked_sql('customer', P2)} SELECT x.rid AS rid_a, y.rid AS rid_b, x.dup FROM ba x JOIN bb y ON x.dup = y.dup AND x.bin = y.bin WHERE abs(x.rid - y.rid) <= 600")
def _(spark, sf):
    """A record a second on either side; partners are at most ten minutes apart."""
    a, b = (x.select("rid", "rec", F.timestamp_seconds(F.col("rid") + 1_600_000_000).alias("ts")) for x in snapshots(spark, sf, "customer"))
    return streams.both_streamed(spark, a, b, P2, "10 minutes", "30 days")
