"""Measured runs, schemes, vectors, whole texts, and the parts of the surface that came with them."""

import math
import random

import pytest
from pyspark.sql import functions as F

from oblink.functions import grams
from oblink.functions.hashing import MODULUS, permutation, phash_int
from oblink.operators import baselines, binjoin, compare, families, scan, smoothing
from oblink.plans import linkage, measures, sqlfront, views
from oblink.plans.params import SMALL, LinkParams
from oblink.queries import core, experiments
from oblink.sources.tables import new_folder, snapshots, stored, table
from oblink.streaming import streams

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_runs_report_seconds_and_cpu(spark):
    got, secs, cpu = experiments.measured_run(spark, lambda: spark.range(3_000_000).selectExpr("sum(hash(id))").count())
    assert got == 1 and secs > 0 and 0 < cpu < 60


@pytest.mark.parametrize("how", ["plain", "window", "serial"])
def test_a_run_compares_all_slots(spark, how):
    n, l = 256, 16
    sigma = math.ceil(n / l)
    bins = []
    for k in (0, 1):
        v = [r["v"] for r in core._ints(spark, SF, k).where(F.col("rid") < 2 * n).collect()]
        size = [0] * l
        for x in v:
            size[x * l // 65536] += 1
        bins.append(size)
    want = sum(math.ceil(a / sigma) * math.ceil(b / sigma) for a, b in zip(*bins, strict=True)) * sigma * sigma
    assert experiments.numbers_run(spark, SF, n, l, how)() == want


def test_the_line_is_measured(spark):
    got = experiments.measured_line(spark, SF, [(256, 16), (512, 16)]).collect()
    assert [r["n"] for r in got] == [256, 512] and all(r["secs"] > 0 and r["cpu_secs"] > 0 and r["c"] > 0 for r in got)


def test_linear_scan_equals_the_others(spark):
    rng = random.Random(1)
    data = sorted((d, rng.randrange(4), rng.randrange(1, 3), i) for d in range(2) for i in range(30))
    df = spark.createDataFrame(data, "dup int, tag long, tid int, sbin int").repartition(3)
    want = rows(scan.window(df, ["dup", "tag"], ["tid", "sbin"]))
    assert rows(scan.linear(df, binjoin.ORDER)) == want and scan.linear(df, binjoin.ORDER).rdd.getNumPartitions() == 1
    assert rows(scan.linear(df.limit(0), binjoin.ORDER)) == []


def test_sums_before_go_over_blocks(spark):
    rng = random.Random(2)
    data = [(i % 3, i // 3, rng.randrange(9)) for i in range(90)]
    df = spark.createDataFrame(data, "dup int, bin int, n long")
    got = {(r["dup"], r["bin"]): r["at"] for r in scan.before(df, ["dup"], F.floor(F.col("bin") / 4), ["bin"], F.col("n"), "at").collect()}
    assert got == {(d, b): sum(n for e, c, n in data if e == d and c < b) for d, b, _ in data}


def test_parties_must_have_one_shape(spark):
    a, b = snapshots(spark, SF, "customer")
    p = SMALL.but(d=2, l=16)
    bins = [smoothing.bins_of(families.block(x, q), x.count(), q, k) for k, (x, q) in enumerate(((a, p), (b, p), (b, p.but(l=32)), (b, p.but(d=3))))]
    linkage.agreed(bins[0], bins[1])
    for other in bins[2:]:
        with pytest.raises(ValueError, match="unlike"):
            linkage.agreed(bins[0], other)


def test_schemes_that_leak_only_sizes(spark):
    a, b = snapshots(spark, SF, "customer")
    other = b.withColumn("rec", F.lit("x"))
    assert views.leaks_only_size(lambda x, y: baselines.neighbourhood_comparisons(x.count(), y.count(), 10), [(a, b), (a, other)])
    assert not views.leaks_only_size(lambda x, y: x.join(y, "rec").count(), [(a, a), (a, a.withColumn("rec", F.lit("x")))])
    with pytest.raises(ValueError, match="sizes"):
        views.leaks_only_size(lambda x, y: 1, [(a, b), (a, b.limit(3))])


@pytest.mark.parametrize("n_a,n_b,window,passes", [(5, 4, 3, 1), (2, 0, 10, 2), (0, 0, 3, 1), (30, 20, 10, 3)])
def test_neighbourhood_comparisons(n_a, n_b, window, passes):
    n = n_a + n_b
    assert baselines.neighbourhood_comparisons(n_a, n_b, window, passes) == passes * sum(1 for i in range(n) for j in range(i + 1, n) if j - i <= window)


def test_more_passes_find_more(spark):
    a, b = snapshots(spark, SF, "customer")
    keys = [F.reverse("rec"), F.col("rec")]
    one, two = (set(rows(baselines.sorted_passes(a, b, 3, keys[:k]))) for k in (1, 2))
    assert one < two and two == one | set(rows(baselines.sorted_passes(a, b, 3, keys[1:])))


def test_percentiles_of_bins(spark):
    df = spark.createDataFrame([(i,) for i in range(101)], "n long")
    assert rows(measures.bin_percentiles(df, "n")) == [(0.5, 50.0), (0.9, 90.0), (0.99, 99.0)]


def test_vector_recall_rises_with_repetitions_and_falls_with_length(spark):
    got = {(r["t"], r["d"]): r for r in experiments.vector_recall(spark, SF, 0.3, ((2, 4), (8, 4), (2, 16))).collect()}
    assert got[2, 4]["n_true"] > 0 and got[8, 4]["recall"] <= got[2, 4]["recall"] <= got[2, 16]["recall"]
    assert got[8, 4]["c"] < got[2, 4]["c"] < got[2, 16]["c"]
    vectors = {r["vec_id"]: (r["embedding"], r["label"]) for r in table(spark, SF, "embeddings").collect()}

    def cosine(x, y):
        return sum(a * b for a, b in zip(x, y, strict=True)) / math.sqrt(sum(a * a for a in x) * sum(b * b for b in y))

    near = sum(1 for i, (x, s) in vectors.items() for j, (y, t) in vectors.items() if i % 2 == 0 and j % 2 == 1 and s == t and cosine(x, y) >= 0.3)
    assert got[2, 4]["n_true"] == near


def test_recall_of_whole_texts(spark, tmp_path):
    rng = random.Random(3)
    words = lambda n: [f"w{rng.randrange(4000)}" for _ in range(n)]
    texts = []
    for k in range(20):
        w = words(300)  # far beyond 400 characters
        near = list(w)
        near[250] = "changed"
        texts += [(2 * k, " ".join(w)), (2 * k + 1, " ".join(near if k % 2 else words(300)))]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = experiments.text_recall(spark, str(tmp_path), 0.7, ((1, 8),)).first()
    assert got["n_true"] == 10 and got["recall"] >= 0.9


def test_short_items_are_found(spark):
    docs = [(1, "the cat sat on the mat today"), (2, "concatenate sat"), (3, "one two three four five sixty"), (4, None), (5, "x\none two three four five six\ny"), (6, "cat")]
    items = [(1, "cat"), (2, "cat sat"), (3, "one two three four five six"), (4, "two three four five"), (5, "not there at all in any text"), (6, None)]
    got = rows(core.contained(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")))
    assert got == sorted((d, i) for d, t in docs for i, x in items if t and x and x in t)


def test_sql_bin_is_the_bin(spark):
    a, _ = snapshots(spark, SF, "customer")
    p = SMALL.but(d=3, l=64)
    sqlfront.register_bin(spark, p, 2, "obl_bin_test")
    a.createOrReplaceTempView("bin_party")
    assert rows(spark.sql("SELECT rid, obl_bin_test(rec) AS bin FROM bin_party")) == rows(families.block(a, p).where("dup = 2").select("rid", "bin"))


def test_streams_of_two_parties(spark):
    a, b = (x.select("rid", "rec", F.timestamp_seconds(F.col("rid") + 1_600_000_000).alias("ts")) for x in snapshots(spark, SF, "customer"))
    p = SMALL.but(d=2, l=32)
    got = rows(streams.both_streamed(spark, a, b, p, "20 seconds", "1 day"))
    ba, bb = (families.block(x, p).withColumnRenamed("rid", f"rid_{c}") for x, c in ((a, "a"), (b, "b")))
    want = rows(ba.join(bb, ["dup", "bin"]).where("abs(rid_a - rid_b) <= 20").select("rid_a", "rid_b", "dup"))
    assert got == want and want


def test_a_stream_tells_full_bins_once(spark):
    a, _ = snapshots(spark, SF, "customer")
    p = SMALL.but(d=2, l=8)
    want = rows(families.bin_sizes(families.block(a, p)).where("cnt > 16").select("dup", "bin"))
    assert rows(streams.overfull(spark, a, p, 16)) == want and want


def test_late_rows_are_counted(spark):
    got = streams.lateness(spark, SF, "1 hour").collect()
    n = table(spark, SF, "events").count()
    assert sum(r["on_time"] + r["late"] for r in got) == n and 0 < sum(r["late"] for r in got) <= n // 2


def test_prepared_tables_follow_the_files(spark, tmp_path):
    source = table(spark, SF, "customer")
    source.where("c_custkey < 60").write.parquet(f"{tmp_path}/customer.parquet")
    n = core._prepared(spark, str(tmp_path), "customer", core.P2)[1][0].count()
    source.write.mode("overwrite").parquet(f"{tmp_path}/customer.parquet")
    assert core._prepared(spark, str(tmp_path), "customer", core.P2)[1][0].count() > n


def test_written_tables_need_a_shared_folder(spark, monkeypatch):
    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):  # noqa: N802
            return None

    class Conf:
        def get(self, _, default):
            return default

    class Session:
        sparkContext, conf = Context(), Conf()  # noqa: N815

    with pytest.raises(ValueError, match=r"spark\.checkpoint\.dir"):
        new_folder(Session(), "x")
    assert stored(spark.range(3), "x").count() == 3


def test_cosine_matcher(spark):
    a, b = (spark.createDataFrame(x, "rid long, vec array<float>") for x in ([(1, [1.0, 0.0]), (2, [0.0, 2.0])], [(3, [5.0, 0.1]), (4, [1.0, 1.0]), (5, [0.0, 0.1])]))
    assert rows(baselines.all_pairs(a, b, compare.cosine(0.99))) == [(1, 3), (2, 5)]


def test_recall_of_texts_equals_brute_force(spark, tmp_path, monkeypatch):
    """Copies, near copies, a passage that is in all texts, texts of few words and of none; characters are read once for all points."""
    rng = random.Random(11)
    common = [f"c{i}" for i in range(12)]
    texts = ["", " ", None, "one", "one", "one  two", "one two", "a b c d e", "a b c d e"]
    for _ in range(25):
        w = common + [f"w{rng.randrange(500)}" for _ in range(rng.randint(0, 40))]
        texts += [" ".join(w)] * rng.choice([1, 1, 3])
        for _ in range(2):
            texts.append("\n".join(x if rng.random() > 0.03 else "new" for x in w))
    rng.shuffle(texts)
    docs = list(enumerate(texts))
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")

    def refuse(*_):
        raise AssertionError("a pass over the texts for each point")

    block = families.block
    monkeypatch.setattr(families, "block", refuse)
    points = ((1, 8), (2, 8), (2, 3))
    got = {(r["t"], r["d"]): tuple(r)[2:] for r in experiments.text_recall(spark, str(tmp_path), 0.7, points).collect()}
    sets = {}
    for i, x in docs:
        w = (x or "").split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    true = {(i, j) for i in sets for j in sets if i % 2 == 0 and j % 2 == 1 and (k := len(sets[i] & sets[j])) and k >= 0.7 * (len(sets[i]) + len(sets[j]) - k)}
    assert len(true) > 60 and any(texts[i].split() != texts[j].split() for i, j in true)
    for t, d in points:
        own = {}
        for r in block(spark.createDataFrame(docs, "rid long, rec string").where("rec is not null"), LinkParams(n_gram=5, t=t, d=d, l=1024)).collect():
            own.setdefault(r["rid"], set()).add((r["dup"], r["bin"]))
        found = sum(1 for i, j in true if own[i] & own[j])
        c = sum(len(own[i] & own[j]) for i in own for j in own if i % 2 == 0 and j % 2 == 1)
        assert got[t, d] == (c, len(true), found, round(found / len(true), 6))


def test_recall_of_texts_without_true_pairs(spark, tmp_path):
    spark.createDataFrame([(0, "one"), (1, "two"), (2, None)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = experiments.text_recall(spark, str(tmp_path), 0.7, ((1, 8),)).first()
    assert (got["n_true"], got["n_found"], got["recall"]) == (0, 0, None)


@pytest.mark.parametrize("n", [1, 2, 3, 5, 9])
def test_packed_grams_equal_plain_ones(monkeypatch, n):
    """Short and empty texts, characters beyond what packs, and texts taken together in several parts."""
    rng = random.Random(n)
    texts = ["", None, "a", "ab", "\x00a", "a\x00", "\x00\x00\x00", "\U0001f600\U0001f601 wide \u4e00\u4e8c\u4e09\u56db\u4e94", *["".join(rng.choice("ab \x00\u0fff\u1000\U0010ffff") for _ in range(rng.randint(0, 30))) for _ in range(60)]]
    perms = [permutation(i, "s") for i in range(5)]
    want = [[min((phash_int(g) * a + b) % MODULUS for g in {s[i : i + n] for i in range(max(1, len(s) - n + 1))}) for a, b in perms] for s in (x or "" for x in texts)]
    for size, kept in ((1 << 21, 1 << 19), (40, 3)):
        monkeypatch.setattr(grams, "AT_ONCE", size)
        monkeypatch.setattr(grams, "KEPT", kept)
        assert grams._minima(texts, n, perms).tolist() == want
    assert grams._minima([], n, perms).shape == (0, 5)
