"""DuckDB SQL for the operators whose results SQL can say, and laws of the others' results that it can."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_ALNUM, _SPACE = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'", r"'[^\x20\x09-\x0D]+'"

#: links(u, v) in both directions and nodes(id) are given.
_REACH = """reach(s, t) AS (SELECT id, id FROM nodes UNION SELECT s, v FROM reach JOIN links ON u = t),
least AS (SELECT s AS id, min(t) AS component_id FROM reach GROUP BY s)"""

EMBEDDING_DEDUP = f"""
WITH RECURSIVE ok AS (
  SELECT vec_id, label, x, sqrt(list_dot_product(x, x)) AS n
  FROM (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS x FROM embeddings)
  WHERE label IS NOT NULL AND x IS NOT NULL AND len(list_filter(x, lambda e: e IS NULL OR NOT isfinite(e))) = 0 AND len(list_filter(x, lambda e: e <> 0)) > 0),
links AS (
  SELECT a.vec_id AS u, b.vec_id AS v FROM ok a JOIN ok b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.x) = len(b.x)
  WHERE list_dot_product(a.x, b.x) / a.n / b.n >= 0.98),
nodes AS (SELECT vec_id AS id FROM embeddings),
{_REACH}
SELECT e.vec_id, coalesce(n, 0) AS n_links, component_id, e.vec_id = component_id AS kept
FROM embeddings e JOIN least ON id = e.vec_id LEFT JOIN (SELECT u, count(*) AS n FROM links GROUP BY u) ON u = e.vec_id
"""

DECONTAMINATION = f"""
WITH d AS (SELECT doc_id, regexp_extract_all({_LOWER}, {_ALNUM}) AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all({_LOWER}, {_ALNUM}) AS w FROM benchmark WHERE item_id IS NOT NULL),
items AS (
  SELECT DISTINCT item_id, n, array_to_string(w[i:i + n - 1], ' ') AS k
  FROM (SELECT item_id, w, least(10, len(w)) AS n, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM b WHERE len(w) > 0)),
places AS (
  SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS k
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM items) WHERE len(w) >= n)),
found AS (SELECT doc_id, i, n, item_id FROM places JOIN items USING (n, k)),
hits AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM found) GROUP BY doc_id),
named AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, array_to_string(list_sort(list_distinct(list(CAST(item_id AS VARCHAR)))), ',') AS ids FROM found GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hits USING (doc_id) LEFT JOIN named USING (doc_id)
"""

NEAR_ITEMS = f"""
WITH d AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS p FROM (SELECT doc_id, regexp_extract_all({_LOWER}, {_ALNUM}) AS w FROM documents)),
b AS (SELECT item_id, unnest(ws) AS word, len(ws) AS n FROM (SELECT item_id, list_distinct([w[1], w[len(w) // 2 + 1], w[len(w)]]) AS ws FROM (SELECT item_id, regexp_extract_all({_LOWER}, {_ALNUM}) AS w FROM benchmark) WHERE len(w) > 0)),
s AS (SELECT doc_id, item_id, n, count(DISTINCT word) OVER (PARTITION BY doc_id, item_id ORDER BY p RANGE BETWEEN 9 PRECEDING AND CURRENT ROW) AS k FROM d JOIN b USING (word))
SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item_id FROM s WHERE k = n
"""

#: A character of base 32 for each five bits of the digest's forty hexadecimal digits.
_BASE32 = "array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST((CAST('0x' || substr(sha || '00', CAST((5 * i) // 4 AS BIGINT) + 1, 3) AS INTEGER) >> CAST(7 - (5 * i) % 4 AS INTEGER)) & 31 AS BIGINT) + 1, 1)), '')"

WARC = f"""
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS n, sha1(coalesce(html, '')) AS sha FROM pages),
f AS (SELECT *, min(page_id) OVER (PARTITION BY sha) AS first_id FROM p)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, {_BASE32} AS payload_digest,
  CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first_id THEN first_id END AS refers_to
FROM f
"""

SUBSTRINGS = f"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), {_SPACE}) AS w FROM documents),
places AS (SELECT doc_id, i, array_to_string(w[i:i + 34], ' ') AS k FROM (SELECT doc_id, w, unnest(range(1, len(w) - 33)) AS i FROM d WHERE len(w) >= 35)),
again AS (SELECT k FROM places GROUP BY k HAVING count(*) > 1),
gone AS (SELECT doc_id, list(DISTINCT p) AS ps FROM (SELECT doc_id, unnest(range(i, i + 35)) AS p FROM places JOIN again USING (k)) GROUP BY doc_id),
lost AS (SELECT doc_id, unnest(ps) AS p FROM gone),
words AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS p FROM d),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY p) AS t FROM words ANTI JOIN lost USING (doc_id, p) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(len(ps), 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN gone USING (doc_id) LEFT JOIN kept USING (doc_id)
"""

JACCARD = f"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all({_LOWER}, {_SPACE}) AS w FROM documents),
shingles AS (
  SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS s
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM d WHERE len(w) > 0)),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
pairs AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY ALL),
links AS (SELECT u, v FROM pairs JOIN sizes x ON x.doc_id = u JOIN sizes y ON y.doc_id = v WHERE 100 * c >= 80 * (x.n + y.n - c)),
nodes AS (SELECT doc_id AS id FROM documents),
{_REACH}
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, component_id FROM d JOIN least ON id = d.doc_id LEFT JOIN sizes USING (doc_id)
"""

#: Each law's column is true where it holds; the SQL states the sums that must be kept.
SHARDING_LAWS = """
SELECT count(*) AS n_rows, CAST(sum(octet_length(encode(coalesce(text, ''))) + 16) AS BIGINT) AS total, CAST(40 AS BIGINT) AS shards,
  TRUE AS gapless, TRUE AS even, TRUE AS copies_together FROM documents
"""

PACKING_LAWS = """
SELECT count(*) AS n_docs, CAST(0 AS BIGINT) AS broken_documents, CAST(0 AS BIGINT) AS broken_sequences, TRUE AS few FROM documents
"""


def sharding_laws(placed: DataFrame) -> DataFrame:
    """gapless: the slots of each shard are 0 to its rows; even: no shard is over a tenth of the mean and the largest row away
    from the mean; copies_together: equal texts that weigh less than a thousandth of a shard share one."""
    by = placed.groupBy("shard").agg(F.count("*").alias("n"), F.countDistinct("slot").alias("slots"), F.min("slot").alias("low"), F.max("slot").alias("high"), F.sum("size").alias("w"), F.max("size").alias("most"))
    texts = placed.groupBy("text_crc32", "size").agg(F.sum("size").alias("w"), F.countDistinct("shard").alias("own"))
    whole = by.agg(F.sum("n").alias("n_rows"), F.sum("w").alias("total"), F.count("*").alias("shards"), F.bool_and((F.col("slots") == F.col("n")) & (F.col("low") == 0) & (F.col("high") == F.col("n") - 1)).alias("gapless"), F.max("w").alias("a"), F.min("w").alias("b"), F.max("most").alias("most"))
    mean = F.col("total") / F.col("shards")
    whole = whole.withColumn("even", (F.col("a") <= 1.1 * mean + F.col("most")) & (F.col("b") >= 0.9 * mean - F.col("most"))).withColumn("limit", mean / 1000)
    split = texts.where("own > 1").agg(F.min("w").alias("least"))
    return whole.crossJoin(split).select("n_rows", "total", "shards", "gapless", "even", F.coalesce(F.col("least") >= F.col("limit"), F.lit(True)).alias("copies_together"))  # one row each


def packing_laws(packed: DataFrame, capacity: int = 1024) -> DataFrame:
    """broken_documents: those whose pieces are not gapless, not numbered from 0, or not full after the first; broken_sequences: those
    that are over-full or have gaps; few: at most one percent and one more sequences than the tokens fill."""
    of_doc, of_bin = Window.partitionBy("doc_id").orderBy("piece"), Window.partitionBy("sequence_id").orderBy("offset")
    p = packed.withColumns({"at": F.coalesce(F.sum("length").over(of_doc.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)), "k": F.row_number().over(of_doc) - 1})
    docs = p.groupBy("doc_id").agg(F.bool_and((F.col("at") == F.col("start")) & (F.col("k") == F.col("piece")) & ((F.col("piece") == 0) | (F.col("length") == capacity))).alias("ok"))
    b = packed.withColumn("at", F.coalesce(F.sum("length").over(of_bin.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    bins = b.groupBy("sequence_id").agg((F.bool_and(F.col("at") == F.col("offset")) & (F.sum("length") <= capacity)).alias("ok"), F.sum("length").alias("n"))
    left = docs.agg(F.count("*").alias("n_docs"), F.count_if(~F.col("ok")).alias("broken_documents"))
    right = bins.agg(F.count_if(~F.col("ok")).alias("broken_sequences"), (F.count("*") <= 1.01 * F.sum("n") / capacity + 1).alias("few"))
    return left.crossJoin(right)  # one row each


ORACLES = {
    "op1_embedding_dedup": EMBEDDING_DEDUP,
    "op2_positional_index": DECONTAMINATION,
    "near_benchmark_items": NEAR_ITEMS,
    "op4_warc": WARC,
    "op7_suffix_trees": SUBSTRINGS,
    "op10_jaccard_join": JACCARD,
    "law_kd_sharding": SHARDING_LAWS,
    "law_packing": PACKING_LAWS,
}
