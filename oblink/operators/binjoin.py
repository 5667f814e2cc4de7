"""Joins of smoothed bins on their tags: the oblivious plan step by step, and the plain distributed join."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from oblink.functions.hashing import HASH_RANGE, phash
from oblink.operators import scan
from oblink.operators.smoothing import BLOCK, SLICES
from oblink.sources.tables import stored

ORDER = ["dup", "tag", "tid", "sbin"]


def combine(bins_a: DataFrame, bins_b: DataFrame) -> DataFrame:
    """Both parties' bins with their origin."""
    return bins_a.select("dup", "tag", F.lit(1).alias("tid"), "sbin").unionByName(bins_b.select("dup", "tag", F.lit(2).alias("tid"), "sbin"))


def group_dims(combined: DataFrame, how: str = "window") -> DataFrame:
    """a1 and a2, the numbers of bins of either party with the row's tag, on every row."""
    if how == "agg":
        dims = combined.groupBy("dup", "tag").agg(F.count_if(F.col("tid") == 1).alias("a1"), F.count_if(F.col("tid") == 2).alias("a2"))
        return combined.join(dims, ["dup", "tag"])
    if how == "serial":
        return scan.backward(scan.linear(combined, ORDER), ["dup", "tag"]).select("dup", "tag", "tid", "sbin", "a1", "a2")
    run = {"window": scan.window, "two_level": scan.two_level, "block_merge": scan.block_merge}[how]
    forward = run(combined, ["dup", "tag"], ORDER if how != "window" else ["tid", "sbin"])
    return scan.backward(forward, ["dup", "tag"]).select("dup", "tag", "tid", "sbin", "a1", "a2")


def output_size(dims: DataFrame) -> int:
    """Rows of the join: each left row meets a2 right ones."""
    return dims.where("tid = 1").agg(F.sum("a2")).first()[0] or 0


def target_positions(dims: DataFrame) -> DataFrame:
    """First slot of each row in its side's output: left row u of a group fills a2 slots from G + u a2 on, where G is the
    size of all groups before; right row v starts at G + v and comes back every a2 slots. Groups without partner vanish."""
    live = dims.where("a1 > 0 and a2 > 0")
    place = live.withColumn("k", F.row_number().over(Window.partitionBy("dup", "tag", "tid").orderBy("sbin")) - 1)
    groups = place.groupBy("dup", "tag").agg((F.max("a1") * F.max("a2")).alias("size"))
    # Offsets by repetition first, then inside it: the outer window has a row a repetition.
    inner = scan.before(groups, ["dup"], F.floor(F.col("tag") / BLOCK), ["tag"], F.col("size"), "g0")
    outer = groups.groupBy("dup").agg(F.sum("size").alias("whole")).withColumn("before", F.sum("whole").over(Window.orderBy("dup")) - F.col("whole"))
    at = inner.join(F.broadcast(outer.select("dup", "before")), "dup").select("dup", "tag", (F.col("before") + F.col("g0")).alias("g"))
    first = F.when(F.col("tid") == 1, F.col("g") + F.col("k") * F.col("a2")).otherwise(F.col("g") + F.col("k"))
    return place.join(at, ["dup", "tag"]).select("dup", "tag", "tid", "sbin", "a1", "a2", "k", "g", first.cast("long").alias("target"))


def distribute(rows: DataFrame, beta: int, mode: str = "hops") -> DataFrame:
    """Moves rows from their rank among the live rows of their side to the target, by powers of two from the largest on.
    Each hop is arithmetic on a column: nothing is moved between machines until the positions are used."""
    if mode == "direct":
        return rows.withColumn("pos", F.col("target"))
    gamma = max(0, (beta - 1).bit_length())
    hops = F.array(*[F.lit(1 << k) for k in reversed(range(gamma))]) if gamma else F.array().cast("array<int>")
    return rows.withColumn("pos", F.aggregate(hops, F.col("start").cast("long"), lambda p, h: p + F.when(F.col("target") - p >= h, h).otherwise(0)))


def starts(targets: DataFrame, tid: int) -> DataFrame:
    """Rows of one side with the place they hold before the distribution."""
    return scan.positions(targets.where(F.col("tid") == tid), ["target", "dup", "sbin"], "start")


def expand(dist: DataFrame, beta: int, mode: str = "fill") -> DataFrame:
    """Copies each left row into all its slots. "fill" lays the rows on all output slots and fills the gaps downwards
    inside each group; "explode" makes the copies directly."""
    if mode == "explode":
        return dist.select("dup", "tag", "sbin", "a2", "g", F.explode(F.sequence(F.col("target"), F.col("target") + F.col("a2") - 1)).alias("out"))
    spans = dist.select("dup", "tag", "a1", "a2", "g").distinct()
    empty = spans.select("dup", "tag", "a2", "g", F.explode(F.sequence(F.col("g"), F.col("g") + F.col("a1") * F.col("a2") - 1)).alias("out"))
    laid = empty.join(dist.select("dup", "tag", F.col("pos").alias("out"), "sbin"), ["dup", "tag", "out"], "left")
    return scan.fill_down(laid, "sbin", ["dup", "tag"], ["out"])


def align(left: DataFrame, targets: DataFrame) -> DataFrame:
    """Gives each slot of the expanded left table its right partner: slot offset modulo a2."""
    right = targets.where("tid = 2").select("dup", "tag", F.col("k").cast("long").alias("v"), F.col("sbin").alias("sbin_b"))
    return left.withColumn("v", (F.col("out") - F.col("g")) % F.col("a2")).join(right, ["dup", "tag", "v"]).select("dup", "tag", F.col("sbin").alias("sbin_a"), "sbin_b", "out")


def oblivious_join(bins_a: DataFrame, bins_b: DataFrame, how: str = "window", mode: str = "hops", expansion: str = "fill") -> DataFrame:
    dims = stored(group_dims(combine(bins_a, bins_b), how), "dims")
    beta = output_size(dims)
    targets = stored(target_positions(dims), "targets")
    left = distribute(starts(targets, 1), beta, mode)
    return align(expand(left, beta, expansion), targets).select("dup", "tag", "sbin_a", "sbin_b")


def fast_join(bins_a: DataFrame, bins_b: DataFrame) -> DataFrame:
    """The plain equi-join on (dup, tag). At test size it is broadcast; bins written with sources.bucketed() join without a
    shuffle."""
    a, b = bins_a.select("dup", "tag", F.col("sbin").alias("sbin_a")), bins_b.select("dup", "tag", F.col("sbin").alias("sbin_b"))
    return a.join(b, ["dup", "tag"])


def per_repetition(bins_a: DataFrame, bins_b: DataFrame, d: int) -> DataFrame:
    """One join for each repetition, then their union: the other reading of the repetitions."""
    out = None
    for r in range(d):
        one = fast_join(bins_a.where(F.col("dup") == r), bins_b.where(F.col("dup") == r))
        out = one if out is None else out.unionByName(one)
    return out


def one_to_one(sizes_a: DataFrame, sizes_b: DataFrame) -> DataFrame:
    """Matching of unsplit bins by number."""
    return sizes_a.withColumnRenamed("cnt", "cnt_a").join(sizes_b.withColumnRenamed("cnt", "cnt_b"), ["dup", "bin"])


def shuffle_pairs(pairs: DataFrame, seed: str) -> DataFrame:
    """Release order of the joined bins inside each repetition."""
    h = phash(F.lit(f"{seed}|pair|"), F.col("dup"), F.lit("|"), F.col("sbin_a"), F.lit("|"), F.col("sbin_b"))
    hashed = pairs.withColumn("_h", h)
    return scan.before(hashed, ["dup"], F.floor(F.col("_h") * SLICES / HASH_RANGE), ["_h", "sbin_a", "sbin_b"], F.lit(1).cast("long"), "ord").withColumn("ord", F.col("ord").cast("int")).select(*pairs.columns, "ord")
