"""SQL front door: functions for SQL users, a table function, and a linkage as one statement."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from oblink.functions.grams import LONGEST
from oblink.functions.hashing import MODULUS, permutation, phash_int, primes
from oblink.plans.params import LinkParams


@udtf(returnType="dup int, bin int")
class Blocks:
    """One row for each repetition: the bin of a record."""

    def eval(self, rec: str, n: int, t: int, d: int, l: int, seed: str):
        s = rec or ""
        hashes = {phash_int(s[i : i + n]) for i in range(max(1, len(s) - n + 1))}
        for r in range(d):
            rho = 0
            for k in range(t):
                a, b = permutation(r * LONGEST + k, seed)
                rho += min((a * h + b) % MODULUS for h in hashes)
            p1, p2 = primes(r, seed)
            yield r, rho % p1 * p2 % p1 % l


def register(spark: SparkSession) -> None:
    """Temporary SQL functions obl_hash and obl_grams, and the table function obl_blocks; register_bin() adds obl_bin."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION obl_hash(s STRING) RETURNS BIGINT RETURN CAST(conv(substring(md5(s), 1, 7), 16, 10) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION obl_grams(s STRING, n INT) RETURNS ARRAY<STRING> RETURN CASE WHEN length(s) < n THEN array(s) ELSE array_distinct(transform(sequence(1, length(s) - n + 1), i -> substring(s, i, n))) END")
    spark.udtf.register("obl_blocks", Blocks)


def register_bin(spark: SparkSession, p: LinkParams, repetition: int = 0, name: str = "obl_bin") -> None:
    """A temporary SQL function of a record: its bin in one repetition of these parameters, of built-in functions only."""
    register(spark)
    rho = " + ".join(f"array_min(transform(obl_grams(coalesce(rec, ''), {p.n_gram}), g -> ({a}L * CAST(conv(substring(md5(g), 1, 7), 16, 10) AS BIGINT) + {b}L) % {MODULUS}L))" for k in range(p.t) for a, b in [permutation(repetition * LONGEST + k, p.seed)])
    p1, p2 = primes(repetition, p.seed)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(rec STRING) RETURNS INT RETURN CAST((({rho}) % {p1}L * {p2}L) % {p1}L % {p.l} AS INT)")


def link_sql(spark: SparkSession, a_view: str, b_view: str, p: LinkParams, where: str = "x.rec = y.rec") -> str:
    """The fast path as one statement over two views (rid, rec): grams are exploded and hashed once, all minima are columns
    of one hash aggregate, and bins join on (dup, bin)."""
    register(spark)
    order = [(r, k) for r in range(p.d) for k in range(p.t)]
    tasks = spark.conf.get("spark.sql.shuffle.partitions")  # small files of many records are few tasks otherwise
    minima = ", ".join(f"min(({a}L * h + {b}L) % {MODULUS}L) AS m{r}_{k}" for r, k in order for a, b in [permutation(r * LONGEST + k, p.seed)])

    def bins(view: str) -> str:
        each = ", ".join(f"named_struct('dup', {r}, 'bin', CAST((({' + '.join(f'm{r}_{k}' for k in range(p.t))}) % {p1}L * {p2}L) % {p1}L % {p.l} AS INT))" for r in range(p.d) for p1, p2 in [primes(r, p.seed)])
        grams = f"SELECT rid, obl_hash(g) AS h FROM (SELECT rid, explode(gs) AS g FROM (SELECT rid, obl_grams(coalesce(rec, ''), {p.n_gram}) AS gs FROM (SELECT /*+ REPARTITION({tasks}, rid) */ rid, rec FROM {view})))"
        return f"SELECT rid, inline(array({each})) FROM (SELECT rid, {minima} FROM ({grams}) GROUP BY rid)"

    # Records come to their bins first, so that an equality in `where` joins together with the bin.
    sides = [f"(SELECT {c}.*, dup, bin FROM {view} {c} JOIN b{n} ON b{n}.rid = {c}.rid) {c}" for c, n, view in (("x", "a", a_view), ("y", "b", b_view))]
    return f"WITH ba AS ({bins(a_view)}), bb AS ({bins(b_view)}) SELECT DISTINCT x.rid AS rid_a, y.rid AS rid_b FROM {sides[0]} JOIN {sides[1]} ON x.dup = y.dup AND x.bin = y.bin WHERE {where}"
