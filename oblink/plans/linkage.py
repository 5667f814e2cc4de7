"""Whole linkages."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.operators import binjoin, compare, families, smoothing
from oblink.operators.compare import Matcher
from oblink.plans import measures
from oblink.plans.params import LinkParams
from oblink.sources.tables import stored


@dataclass
class LinkResult:
    matches: DataFrame
    bin_pairs: DataFrame
    cost: DataFrame
    bins_a: DataFrame
    bins_b: DataFrame
    sigma_a: int
    sigma_b: int


def _prepared(df: DataFrame, p: LinkParams, party: int) -> tuple[DataFrame, DataFrame, int, int]:
    binned = stored(families.block(df, p), "binned")
    n = df.count()
    bins = stored(smoothing.bins_of(binned, n, p, party), "bins")
    return binned, bins, n, smoothing.capacity(n, p.l, p.sigma_rule)


def agreed(bins_a: DataFrame, bins_b: DataFrame) -> None:
    """Parties of unlike sizes have unlike capacities, but the numbers of repetitions and of bins are agreed on before."""
    shapes = [x.groupBy("dup").count().agg(F.count("*"), F.min("count"), F.max("count")).first() for x in (bins_a, bins_b)]
    if tuple(shapes[0]) != tuple(shapes[1]):
        raise ValueError(f"the parties were prepared with unlike repetitions or bins: {tuple(shapes[0])} and {tuple(shapes[1])}")


def link(a: DataFrame, b: DataFrame, p: LinkParams, matcher: Matcher, rank: str = "window") -> LinkResult:
    """Blocking, smoothing, bin join, comparison. Ids and counts travel through the join; records are fetched for
    candidate pairs only."""
    (ba, bins_a, _, sa), (bb, bins_b, _, sb) = (_prepared(df, p, k) for k, df in enumerate((a, b)))
    agreed(bins_a, bins_b)
    if p.join == "oblivious":
        pairs = binjoin.oblivious_join(bins_a, bins_b, p.scan)
    elif p.dup_mode == "loop":
        pairs = binjoin.per_repetition(bins_a, bins_b, p.d)
    else:
        pairs = binjoin.fast_join(bins_a, bins_b)
    live = pairs.where("tag >= 0")  # pure-pad bins hold no record that could match
    slots = [smoothing.slots_of(x, y, s, p.seed, rank) for x, y, s in ((ba, bins_a, sa), (bb, bins_b, sb))]
    if matcher.keys and p.join == "fast":
        # A necessary equality joins together with the tag: the pairs are those of the joined bins that can match, and no
        # bin is expanded. What a secure run would compare is still counted by the cost.
        left, right = (x.join(matcher.keyed(df), "rid").withColumnRenamed("rid", f"rid_{c}").drop("sbin", "slot") for x, df, c in ((slots[0], a, "a"), (slots[1], b, "b")))
        matches = left.join(right, ["dup", "tag", *matcher.keys]).select("rid_a", "rid_b").distinct()
    elif matcher.near:
        met = live.select("dup", F.col("tag").alias("bin")).distinct()
        matches = compare.matched(*[x.join(met, ["dup", "bin"], "left_semi") for x in (ba, bb)], a, b, matcher)
    else:
        matches = compare.compare(compare.slot_pairs(live, *slots), a, b, matcher)
    return LinkResult(matches, pairs, measures.cost(bins_a, bins_b, sa, sb), bins_a, bins_b, sa, sb)


def link_plain(a: DataFrame, b: DataFrame, p: LinkParams, matcher: Matcher) -> DataFrame:
    """The same matches without smoothing; each pair is looked at in the first repetition that brings it together. With an
    equality in the matcher, that equality joins too, and no bin is expanded."""
    ba, bb = families.block(a, p), families.block(b, p)
    if matcher.keys:
        left, right = (x.join(matcher.keyed(df), "rid").withColumnRenamed("rid", f"rid_{c}") for x, df, c in ((ba, a, "a"), (bb, b, "b")))
        return left.join(right, ["dup", "bin", *matcher.keys]).select("rid_a", "rid_b").distinct()
    if matcher.near:
        return compare.matched(ba, bb, a, b, matcher)
    pairs = compare.first_common(ba, bb)
    return compare.attach(pairs, a, b, matcher.needs).where(matcher.predicate()).select("rid_a", "rid_b")


def dedupe(df: DataFrame, p: LinkParams, matcher: Matcher) -> DataFrame:
    """Pairs inside one table, the smaller id first."""
    return link_plain(df, df, p, matcher).where("rid_a < rid_b")


def equal_texts(rows: DataFrame) -> DataFrame:
    """(side, rid, cls) of the rows (side, rid, rec) whose whole text some other row has; a cls is one text. Digests only
    tell which texts can occur again; those texts then meet whole."""
    h = rows.withColumn("h", F.sha2("rec", 256))
    again = h.groupBy("h").agg(F.count("*").alias("m")).where("m > 1").select("h")
    copies = h.join(again, "h", "left_semi")
    first = copies.groupBy("h", "rec").agg(F.min(F.struct("side", "rid")).alias("cls"), F.count("*").alias("m")).where("m > 1")
    return stored(copies.join(first.drop("m"), ["h", "rec"]).select("side", "rid", "cls").distinct(), "equal")


def link_equal(a: DataFrame, b: DataFrame) -> DataFrame:
    """link_plain with exact(), for texts of any length. Equal texts share the bin of every repetition, so no signature can
    take a pair out and none is made."""
    same = equal_texts(a.select(F.lit(0).alias("side"), "rid", "rec").unionByName(b.select(F.lit(1).alias("side"), "rid", "rec")))
    left, right = (same.where(F.col("side") == k).select("cls", F.col("rid").alias(f"rid_{c}")) for k, c in enumerate("ab"))
    return left.join(right, "cls").select("rid_a", "rid_b")


def dedupe_equal(df: DataFrame) -> DataFrame:
    """dedupe with exact(), for texts of any length."""
    same = equal_texts(df.select(F.lit(0).alias("side"), "rid", "rec"))
    left, right = (same.select("cls", F.col("rid").alias(f"rid_{c}")) for c in "ab")
    return left.join(right, "cls").where("rid_a < rid_b").select("rid_a", "rid_b")


def clusters(pairs: DataFrame) -> DataFrame:
    """(rid, cluster): the smallest id that pairs reach. Labels are hooked to the least neighbour and edges contracted."""
    cur = stored(pairs.select(F.least("rid_a", "rid_b").alias("u"), F.greatest("rid_a", "rid_b").alias("v")).where("u < v").distinct(), "edges")
    labels = cur.select(F.col("u").alias("rid")).union(cur.select("v")).distinct().withColumn("cluster", F.col("rid"))
    while not cur.isEmpty():
        both = cur.union(cur.select("v", "u"))
        parent = stored(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("x"), F.least("u", "m").alias("y")), "parents")
        labels = labels.join(parent, F.col("cluster") == F.col("x"), "left").select("rid", F.coalesce("y", "cluster").alias("cluster"))
        one = cur.join(parent, F.col("u") == F.col("x")).select(F.col("y").alias("u"), "v").join(parent, F.col("v") == F.col("x")).select("u", F.col("y").alias("v"))
        cur = stored(one.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).where("u < v").distinct(), "edges")
    return labels
