"""Matchers, comparison inside joined bins, and release."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from oblink.functions.grams import ngrams


@dataclass(frozen=True)
class Matcher:
    """needs: columns of either party that the predicate reads, as <name>_a and <name>_b. keys: names whose equality is
    necessary, so that it can join; made has those that are computed from a party's columns. near: all matching pairs
    (rec_a, rec_b) of two tables (rec) of unlike texts, where a join finds them without trying all pairs. grams: bound and length, where the Jaccard similarity
    of the texts' grams decides. alone: pairs with equal keys are the matches ("all": records with equal keys have equal texts, and so
    share all bins) or hardly more than them ("few"), so that the keys join without the bins."""

    needs: tuple[str, ...]
    predicate: Callable[[], Column]
    keys: tuple[str, ...] = ()
    made: Callable[[], dict[str, Column]] = dict
    near: Callable[[DataFrame, DataFrame], DataFrame] | None = None
    grams: tuple[float, int] | None = None
    alone: str | None = None

    def keyed(self, party: DataFrame) -> DataFrame:
        """(rid, keys) of a party."""
        return party.withColumns(self.made()).select("rid", *self.keys)


def exact() -> Matcher:
    return Matcher(("rec",), lambda: F.col("rec_a") == F.col("rec_b"), ("rec",), alone="all")


def truth() -> Matcher:
    return Matcher(("truth_key",), lambda: F.col("truth_key_a") == F.col("truth_key_b"), ("truth_key",), alone="few")


def edit(tau: int) -> Matcher:
    """Edit distance below tau; lengths are looked at first, and the distance stops at the bound."""

    def near() -> Column:
        return (F.abs(F.length("rec_a") - F.length("rec_b")) < tau) & (F.levenshtein("rec_a", "rec_b", tau - 1) >= 0)

    return Matcher(("rec",), near, near=near_edits(near) if 1 <= tau <= 3 else None)


def near_edits(near: Callable[[], Column]) -> Callable[[DataFrame, DataFrame], DataFrame]:
    """Pairs of texts at most two edits apart. A text is cut in two: either the first part has one edit at most, or it has
    both and the second part none. So the texts share one of these keys: the first part without one character or whole,
    or the second part. Texts are lengthened alike so that each has a second part."""

    def found(a: DataFrame, b: DataFrame) -> DataFrame:
        cut = best_cut(a)
        full = F.concat("rec", F.lit("" * (cut + 2)))

        def without_one(n: int) -> list[Column]:
            return [F.concat(F.substring(full, 1, i), F.substring(full, i + 2, n - i - 1)) for i in range(n)]

        def keys(heads: list[Column], tails: list[Column]) -> Column:
            return F.array_distinct(F.array(*[F.xxhash64(F.lit("head"), x) for x in heads], *[F.xxhash64(F.lit("tail"), x) for x in tails]))

        tail = {at: F.substring(full, at + 1, 1 << 30) for at in range(cut - 2, cut + 3)}
        own = keys([F.substring(full, 1, cut), *without_one(cut)], [tail[cut]])
        other = keys([*without_one(cut), *without_one(cut + 1)], list(tail.values()))  # the last one left out: a shorter start
        left, right = (x.where("rec is not null").select(F.col("rec").alias(f"rec_{c}"), F.explode(k).alias("key")) for c, x, k in (("a", a, own), ("b", b, other)))
        return left.join(right, "key").where(near()).select("rec_a", "rec_b").distinct()

    return found


def best_cut(texts: DataFrame) -> int:
    """Where to cut texts so that few share a part; any place gives the same pairs."""
    mean = texts.agg(F.avg(F.length("rec"))).first()[0] or 0
    places = sorted({max(2, round(mean * x)) for x in (0.25, 1 / 3, 0.5, 2 / 3)})
    parts = F.array(*[F.struct(F.lit(c).alias("cut"), F.lit(k).alias("part"), F.xxhash64(x).alias("h")) for c in places for k, x in enumerate((F.substring("rec", 1, c), F.substring("rec", c + 1, 1 << 30)))])
    sizes = texts.select(F.inline(parts)).groupBy("cut", "part", "h").count()
    return min(sizes.groupBy("cut").agg(F.sum(F.col("count") * F.col("count")).alias("pairs")).collect(), key=lambda r: (r["pairs"], r["cut"]), default={"cut": 2})["cut"]


def jaccard(tau: float, n: int = 2) -> Matcher:
    def near() -> Column:
        a, b = ngrams(F.col("rec_a"), n), ngrams(F.col("rec_b"), n)
        return F.size(F.array_intersect(a, b)) >= tau * F.size(F.array_union(a, b))

    return Matcher(("rec",), near, grams=(tau, n))


#: Texts of a block of a bin; two blocks are compared by one product of their gram tables.
BLOCK = 2048


def alike_in_bins(texts_a: DataFrame, texts_b: DataFrame, tau: float, n: int) -> DataFrame:
    """(rec_a, rec_b) of the texts (rec, own) that share a bin and whose Jaccard similarity is at least tau. Bins are cut into
    blocks; a task takes two blocks of one bin, and the sizes of all common sets are one product of tables of zeros and ones."""

    def blocks(x: DataFrame, c: str) -> DataFrame:
        at = x.where("rec is not null").select("rec", F.explode("own").alias("at"))
        count = at.groupBy("at").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("k"))
        dealt = at.join(count, "at").select("at", "rec", F.pmod(F.xxhash64("rec"), "k").alias("blk"))
        return dealt.groupBy("at", "blk").agg(F.collect_list("rec").alias(f"texts_{c}")).drop("blk")

    def run(batches):
        for pdf in batches:
            for left, right in zip(pdf["texts_a"], pdf["texts_b"], strict=True):
                sets = [[{s[i : i + n] for i in range(max(1, len(s) - n + 1))} for s in side] for side in (left, right)]
                place = {g: i for i, g in enumerate({g for side in sets for s in side for g in s})}
                tables = [np.zeros((len(side), len(place)), np.float32) for side in sets]
                for held, side in zip(tables, sets, strict=True):
                    for i, s in enumerate(side):
                        held[i, [place[g] for g in s]] = 1
                size = [np.array([len(s) for s in side]) for side in sets]
                for k in range(0, len(left), 256):  # a strip of the product at a time
                    common = (tables[0][k : k + 256] @ tables[1].T).astype(np.float64)
                    i, j = np.nonzero(common >= tau * (size[0][k : k + 256, None] + size[1] - common))
                    yield pd.DataFrame({"rec_a": np.asarray(left, object)[k + i], "rec_b": np.asarray(right, object)[j]})

    met = blocks(texts_a, "a").join(blocks(texts_b, "b"), "at").select("texts_a", "texts_b")
    tasks = int(met.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return met.repartition(tasks).mapInPandas(run, "rec_a string, rec_b string").distinct()


def cosine(tau: float) -> Matcher:
    def dot(a: str, b: str) -> Column:
        return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)

    return Matcher(("vec",), lambda: dot("vec_a", "vec_b") >= tau * F.sqrt(dot("vec_a", "vec_a") * dot("vec_b", "vec_b")))


#: Vectors of a block of a label; two blocks are compared by one product.
VECTORS = 2048


def near_vectors(a: DataFrame, b: DataFrame, tau: float) -> DataFrame:
    """(rid_a, rid_b) of vectors (rid, vec, label) of one label whose cosine is at least tau, as the predicate of cosine(tau) has it.
    Vectors of a label and a length are cut into blocks, and two blocks are one product. Its sums are in another order, so what
    comes within 1e-9 of the bound is added up again one by one. Vectors whose squares leave that range (zero, not finite, huge) go
    through the predicate itself; those that are null or hold null match nothing."""
    square = F.aggregate("vec", F.lit(0.0), lambda s, x: s + x.cast("double") * x)
    sides = [x.select("rid", "vec", "label", F.size("vec").alias("dim"), square.alias("square")).where("square is not null and label is not null") for x in (a, b)]
    plain = (F.col("square") > 1e-100) & (F.col("square") < 1e100)

    def by_predicate(x: DataFrame, y: DataFrame) -> DataFrame:
        left, right = (z.select(F.col("rid").alias(f"rid_{c}"), F.col("vec").alias(f"vec_{c}"), "label", "dim") for c, z in (("a", x), ("b", y)))
        return left.join(right, ["label", "dim"]).where(cosine(tau).predicate()).select("rid_a", "rid_b")

    counts = [x.where(plain).groupBy("label", "dim").agg(F.ceil(F.count("*") / VECTORS).cast("int").alias(f"k_{c}")) for x, c in zip(sides, "ab", strict=True)]
    blocks = counts[0].join(counts[1], ["label", "dim"])

    def dealt(x: DataFrame, c: str, other: str) -> DataFrame:
        of = x.where(plain).join(blocks, ["label", "dim"])
        return of.select("label", "dim", F.pmod(F.xxhash64("rid"), f"k_{c}").cast("int").alias(f"blk_{c}"), F.explode(F.sequence(F.lit(0), F.col(f"k_{other}") - 1)).alias(f"blk_{other}"), "rid", "vec")

    def pairs(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
        if len(left) and len(right):
            (x, xx), (y, yy) = ((v, np.cumsum(v * v, axis=1)[:, -1]) for v in (np.stack(z["vec"].to_list()).astype(np.float64) for z in (left, right)))
            ids = left["rid"].to_numpy(), right["rid"].to_numpy()
            for k in range(0, len(x), 256):  # a strip of the product at a time
                root = np.sqrt(xx[k : k + 256, None] * yy)
                over = x[k : k + 256] @ y.T - tau * root
                i, j = np.nonzero(over >= -1e-9 * root)
                keep = over[i, j] > 1e-9 * root[i, j]
                close = np.nonzero(~keep)[0]
                one_by_one = np.cumsum(x[k + i[close]] * y[j[close]], axis=1)[:, -1]
                keep[close] = one_by_one >= tau * root[i[close], j[close]]
                out.append((ids[0][k + i[keep]], ids[1][j[keep]]))
        return pd.DataFrame({f"rid_{c}": np.concatenate([z[n] for z in out]) for n, c in enumerate("ab")})

    key = ["label", "dim", "blk_a", "blk_b"]
    found = dealt(sides[0], "a", "b").groupBy(*key).cogroup(dealt(sides[1], "b", "a").groupBy(*key)).applyInPandas(pairs, "rid_a long, rid_b long")
    return found.union(by_predicate(sides[0].where(~plain), sides[1])).union(by_predicate(sides[0].where(plain), sides[1].where(~plain)))


def soundex() -> Matcher:
    return Matcher(("rec",), lambda: F.soundex("rec_a") == F.soundex("rec_b"), ("sound",), lambda: {"sound": F.soundex("rec")})


def custom(needs: tuple[str, ...], predicate: Callable[[], Column]) -> Matcher:
    return Matcher(needs, predicate)


def slot_pairs(bin_pairs: DataFrame, slots_a: DataFrame, slots_b: DataFrame) -> DataFrame:
    """All pairs of real records in joined bin pairs. Each (dup, sbin) has at most sigma rows, so no key is hot."""
    a = slots_a.select("dup", F.col("sbin").alias("sbin_a"), F.col("rid").alias("rid_a"))
    b = slots_b.select("dup", F.col("sbin").alias("sbin_b"), F.col("rid").alias("rid_b"))
    return bin_pairs.join(a, ["dup", "sbin_a"]).join(b, ["dup", "sbin_b"]).select("dup", "rid_a", "rid_b")


def attach(pairs: DataFrame, a: DataFrame, b: DataFrame, needs: tuple[str, ...]) -> DataFrame:
    left, right = (df.select(F.col("rid").alias(f"rid_{c}"), *[F.col(n).alias(f"{n}_{c}") for n in needs]) for df, c in ((a, "a"), (b, "b")))
    return pairs.join(left, "rid_a").join(right, "rid_b")


def compare(pairs: DataFrame, a: DataFrame, b: DataFrame, matcher: Matcher) -> DataFrame:
    """(rid_a, rid_b) of candidate pairs that match. A pair that meets in several repetitions is compared once."""
    once = pairs.select("rid_a", "rid_b").distinct()
    return attach(once, a, b, matcher.needs).where(matcher.predicate()).select("rid_a", "rid_b")


def packed(binned: DataFrame) -> DataFrame:
    """(rid, own): a record's bins, one number for each repetition."""
    return binned.groupBy("rid").agg(F.collect_list(F.shiftleft(F.col("dup").cast("long"), 32) + F.col("bin")).alias("own"))


def with_text(pairs: DataFrame, a: DataFrame, b: DataFrame) -> DataFrame:
    """(rid_a, rid_b) of all records that have the texts of the pairs (rec_a, rec_b)."""
    left, right = (x.select(F.col("rid").alias(f"rid_{c}"), F.col("rec").alias(f"rec_{c}")) for c, x in (("a", a), ("b", b)))
    return pairs.join(left, "rec_a").join(right, "rec_b").select("rid_a", "rid_b")


def matched(binned_a: DataFrame, binned_b: DataFrame, a: DataFrame, b: DataFrame, matcher: Matcher) -> DataFrame:
    """(rid_a, rid_b) of the records that share a bin and match, without expanding a bin, for a matcher with keys, near or grams.
    Keys join together with the bin; a pair that meets in several repetitions is taken in the first one. Near pairs are
    those of unlike texts, and equal texts share their bins."""
    if matcher.grams:
        texts = [party.groupBy("rec").agg(F.min("rid").alias("rid")).join(packed(binned), "rid") for binned, party in ((binned_a, a), (binned_b, b))]
        return with_text(alike_in_bins(*texts, *matcher.grams), a, b)
    if matcher.near:
        pairs = matcher.near(*[x.select("rec").distinct() for x in (a, b)])
        for c, binned, party in (("a", binned_a, a), ("b", binned_b, b)):
            one = party.groupBy("rec").agg(F.min("rid").alias("rid")).join(packed(binned), "rid")
            pairs = pairs.join(one.select(F.col("rec").alias(f"rec_{c}"), F.col("own").alias(f"own_{c}")), f"rec_{c}")
        return with_text(pairs.where(F.arrays_overlap("own_a", "own_b")).select("rec_a", "rec_b"), a, b)
    sides = []
    for c, binned, party in (("a", binned_a, a), ("b", binned_b, b)):
        one = packed(binned).join(matcher.keyed(party), "rid").withColumnRenamed("rid", f"rid_{c}")
        sides.append(one.select(f"rid_{c}", *matcher.keys, F.col("own").alias(f"own_{c}"), F.explode("own").alias("at")))
    both = sides[0].join(sides[1], ["at", *matcher.keys])
    return both.where(F.col("at") == F.array_min(F.array_intersect("own_a", "own_b"))).select("rid_a", "rid_b")


def matched_alone(a: DataFrame, b: DataFrame, matcher: Matcher, own: Column) -> DataFrame:
    """(rid_a, rid_b) of the records that share a bin and match, for a matcher whose keys join alone. own: a record's bins by
    repetition, made of its text. They are held against each other after the join, so a record goes through one shuffle, once."""
    few = matcher.alone == "few"
    sides = [x.withColumns(matcher.made()).select(F.col("rid").alias(f"rid_{c}"), *matcher.keys, *([own.alias(f"own_{c}")] if few else [])) for x, c in ((a, "a"), (b, "b"))]
    both = sides[0].join(sides[1], list(matcher.keys))
    shared = F.exists(F.zip_with("own_a", "own_b", lambda x, y: x == y), lambda same: same)
    return (both.where(shared) if few else both).select("rid_a", "rid_b")


def revealed(party: DataFrame, other: DataFrame, matcher: Matcher) -> DataFrame:
    """The party's own records that have a match, where all records with equal keys match: no pair is made for it."""
    keys = list(matcher.keys)
    return party.join(other.withColumns(matcher.made()).select(*keys).distinct(), keys, "left_semi").select(*party.columns)


def first_common(binned_a: DataFrame, binned_b: DataFrame) -> DataFrame:
    """Pairs that share a bin, each only in the first repetition where it does: all bins travel with the ids, so no second shuffle
    has to take out repeats. They are a column each, since every pair is held against them in compiled code."""
    last = binned_a.agg(F.max("dup")).first()[0]
    reps = range(0 if last is None else last + 1)
    sides = []
    for df, c in ((binned_a, "a"), (binned_b, "b")):
        own = df.groupBy("rid").agg(F.collect_list(F.struct("dup", "bin")).alias("at"), *[F.max(F.when(F.col("dup") == r, F.col("bin"))).alias(f"own{r}_{c}") for r in reps])
        sides.append(own.select(F.col("rid").alias(f"rid_{c}"), *[f"own{r}_{c}" for r in reps], F.inline("at")))
    both = sides[0].join(sides[1], ["dup", "bin"])
    for r in reps[:-1]:
        both = both.where((F.col("dup") <= r) | ~F.coalesce(F.col(f"own{r}_a") == F.col(f"own{r}_b"), F.lit(False)))
    return both.select("rid_a", "rid_b")


def reveal(matches: DataFrame, party: DataFrame, side: str) -> DataFrame:
    """The party's own records that have a match."""
    return party.join(matches.select(F.col(f"rid_{side}").alias("rid")), "rid", "left_semi")
