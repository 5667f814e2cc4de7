"""The registry, and SQL fragments for parties, bins and smoothed bins, written for DuckDB."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from oblink.functions.grams import LONGEST
from oblink.functions.hashing import MODULUS, permutation, primes
from oblink.plans.params import SMALL, LinkParams
from oblink.sources.tables import PLACE, SNAPSHOTS, TYPO

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


#: Parameters by table: catalogue records need longer grams, since their words come from a short list.
PARAMS = {"customer": SMALL, "part": SMALL.but(n_gram=3)}


def phash(expr: str) -> str:
    return f"CAST('0x' || substr(md5({expr}), 1, 7) AS BIGINT)"


def party_sql(name: str) -> str:
    source, key, fields, a, b = SNAPSHOTS[name]
    return f"""base AS (SELECT CAST({key} AS BIGINT) AS k, {fields} AS rec0 FROM {source} WHERE {key} IS NOT NULL),
a AS (SELECT k AS rid, k AS truth_key, rec0 AS rec FROM base WHERE {a}),
b AS (SELECT k AS rid, k AS truth_key, {TYPO} AS rec FROM (SELECT k, rec0, {PLACE} AS p FROM base WHERE {b}))"""


def perms_sql(p: LinkParams) -> str:
    rows = ", ".join(f"({r}, {k}, {a}, {b})" for r in range(p.d) for k in range(p.t) for a, b in [permutation(r * LONGEST + k, p.seed)])
    pq = ", ".join(f"({r}, {x}, {y})" for r in range(p.d) for x, y in [primes(r, p.seed)])
    return f"perms(r, k, pa, pb) AS (VALUES {rows}), pq(r, p1, p2) AS (VALUES {pq})"


def bins_sql(party: str, p: LinkParams, out: str) -> str:
    """CTEs that end in `out` (rid, dup, bin), from a CTE `party` (rid, rec)."""
    n = p.n_gram
    return f"""{out}_g AS (SELECT DISTINCT rid, substr(rec, i, {n}) AS g FROM (SELECT rid, rec, unnest(range(1, greatest(length(rec) - {n} + 2, 2))) AS i FROM {party})),
{out}_h AS (SELECT rid, {phash('g')} AS h FROM {out}_g),
{out}_m AS (SELECT rid, r, k, min((pa * h + pb) % {MODULUS}) AS m FROM {out}_h, perms GROUP BY ALL),
{out} AS (SELECT rid, CAST(s.r AS INT) AS dup, CAST((((rho % p1) * p2) % p1) % {p.l} AS INT) AS bin FROM (SELECT rid, r, CAST(sum(m) AS BIGINT) AS rho FROM {out}_m GROUP BY ALL) s JOIN pq ON s.r = pq.r)"""


def linked_sql(name: str, p: LinkParams) -> str:
    """Both parties and their bins: CTEs a, b, ba, bb."""
    return ",\n".join([party_sql(name), perms_sql(p), bins_sql("a", p, "ba"), bins_sql("b", p, "bb")])


def smooth_sql(party: str, binned: str, p: LinkParams, side: int, out: str) -> str:
    """CTEs {out} (dup, sbin, tag, chunk, real_cnt, pad_cnt) and {out}_slots (dup, sbin, tag, slot, rid)."""
    n_bins = 2 * p.l
    return f"""{out}_s AS (SELECT greatest(1, CAST(ceil(count(*) / {p.l}.0) AS BIGINT)) AS sigma FROM {party}),
{out}_n AS (SELECT dup, bin, count(*) AS cnt FROM {binned} GROUP BY ALL),
{out}_c AS (SELECT dup, bin, cnt, chunks, sum(chunks) OVER (PARTITION BY dup ORDER BY bin) - chunks AS first FROM (SELECT *, CAST(ceil(cnt / CAST(sigma AS DOUBLE)) AS BIGINT) AS chunks FROM {out}_n, {out}_s)),
{out}_k AS (SELECT dup, CAST(first + chunk AS INT) AS sbin, CAST(bin AS BIGINT) AS tag, CAST(chunk AS INT) AS chunk, CAST(least(sigma, cnt - chunk * sigma) AS INT) AS real_cnt FROM (SELECT *, unnest(range(chunks)) AS chunk FROM {out}_c), {out}_s),
{out} AS (SELECT CAST(e.dup AS INT) AS dup, CAST(e.sbin AS INT) AS sbin, coalesce(tag, -(2 * e.sbin + {side + 1})) AS tag, chunk, CAST(coalesce(real_cnt, 0) AS INT) AS real_cnt, CAST(sigma - coalesce(real_cnt, 0) AS INT) AS pad_cnt
  FROM (SELECT d.i AS dup, s.i AS sbin FROM range({p.d}) d(i), range({n_bins}) s(i)) e LEFT JOIN {out}_k k ON e.dup = k.dup AND e.sbin = k.sbin, {out}_s),
{out}_r AS (SELECT *, row_number() OVER (PARTITION BY dup, bin ORDER BY {phash(f"'{p.seed}|rank|' || dup || '|' || rid")}, rid) - 1 AS rank FROM {binned}),
{out}_slots AS (SELECT r.dup, k.sbin, k.tag, CAST(r.rank % sigma AS INT) AS slot, r.rid FROM {out}_r r, {out}_s JOIN {out}_k k ON r.dup = k.dup AND r.bin = k.tag AND r.rank // sigma = k.chunk)"""


def smoothed_sql(name: str, p: LinkParams) -> str:
    return ",\n".join([linked_sql(name, p), smooth_sql("a", "ba", p, 0, "sa"), smooth_sql("b", "bb", p, 1, "sb")])
