"""Plans that must not grow with the square of a bin, against the queries' SQL on a small input."""

import random
from collections import Counter
from decimal import Decimal

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from oblink.llm import quality
from oblink.operators import baselines, compare, families, relops
from oblink.plans.params import LinkParams
from oblink.queries import core, measured
from oblink.sources.tables import snapshots, table
from oblink.streaming import streams

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def run(spark, name, sf=SF):
    return rows(__spark_entry__.queries()[name](spark, str(sf)))


def oracle(name, sf=SF, sql=None):
    con = duckdb.connect()
    for t in ("customer", "supplier"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return sorted(con.execute(sql or __spark_entry__.oracle_sql()[name]).fetchall())


@pytest.fixture
def no_expansion(monkeypatch):
    """Whatever makes all pairs of a bin fails."""

    def refuse(*_):
        raise AssertionError("all pairs of the bins are made")

    monkeypatch.setattr(compare, "slot_pairs", refuse)
    monkeypatch.setattr(compare, "first_common", refuse)
    monkeypatch.setattr(baselines, "plain_blocking", refuse)


KEYED = ["q_match_exact", "q_match_truth", "q_reveal_a", "q_reveal_b"]


@pytest.mark.parametrize("name", KEYED)
def test_an_equality_joins_with_the_bin(spark, no_expansion, name):
    want = oracle(name)
    assert want and run(spark, name) == want


def test_equal_sounds_join_with_the_bin(spark, no_expansion):
    """Only records that share a bin, whatever they sound like; none without a text."""
    names = ["Robert", "Rupert", "Ashcraft", "Ashcroft", "Tymczak", None, "Pfister", "Robert"]
    a, b = (spark.createDataFrame([(i, x) for i, x in enumerate(side)], "rid long, rec string") for side in (names, names[::-1]))
    p = LinkParams(t=1, d=2, l=4)
    binned = [families.block(x, p) for x in (a, b)]
    got = rows(compare.matched(*binned, a, b, compare.soundex()))
    shared = {(x["rid"], y["rid"]) for x in binned[0].collect() for y in binned[1].collect() if (x["dup"], x["bin"]) == (y["dup"], y["bin"])}
    sound = {"Robert": 1, "Rupert": 1, "Ashcraft": 2, "Ashcroft": 2, "Tymczak": 3, "Pfister": 4}
    want = sorted((i, j) for i, j in shared if names[i] and names[::-1][j] and sound[names[i]] == sound[names[::-1][j]])
    assert got == want and len(want) > 8
    assert run(spark, "q_match_soundex") == oracle("q_match_exact")  # these records begin with digits: they are their own codes


@pytest.mark.parametrize("tau", [1, 2, 3])
def test_near_texts_equal_brute_force(spark, tau):
    """Short, empty and repeated texts, edits at both ends and on either side of the cut."""
    rng = random.Random(tau)
    texts = ["", "a", "ab", "abc", "bca", None] + ["".join(rng.choice("abc") for _ in range(rng.randint(1, 14))) for _ in range(150)]

    def edited(s):
        for _ in range(rng.randint(0, 3)):
            i = rng.randint(0, len(s))
            s = rng.choice([s[:i] + "b" + s[i:], s[:i] + s[i + 1 :], s[:i] + "c" + s[i + 1 :]])
        return s

    sides = [list(enumerate(texts)), list(enumerate(edited(s) if s else s for s in texts))]
    a, b = (spark.createDataFrame(x, "rid long, rec string") for x in sides)
    m = compare.edit(tau)
    want = rows(compare.attach(a.select(F.col("rid").alias("rid_a")).crossJoin(b.select(F.col("rid").alias("rid_b"))), a, b, ("rec",)).where(F.levenshtein("rec_a", "rec_b") < tau).select("rid_a", "rid_b"))
    assert len(want) > 50 and rows(baselines.all_pairs(a, b, m)) == want


def test_any_cut_gives_the_same_near_texts(spark, monkeypatch):
    a, b = (x.select("rec").distinct() for x in snapshots(spark, SF, "customer"))
    got = []
    for cut in (2, 5, 30, 60):
        monkeypatch.setattr(compare, "best_cut", lambda _, cut=cut: cut)
        got.append(rows(compare.edit(3).near(a, b)))
    assert got[0] and all(x == got[0] for x in got)


@pytest.mark.parametrize("name", ["q_match_edit", "q_link_oblivious", "q_all_pairs_match", "q_quality"])
def test_near_records_join_by_keys(spark, no_expansion, name):
    want = oracle(name)
    assert want and run(spark, name) == want


@pytest.mark.parametrize("name", ["q_recall", "q_scheme_comparison"])
def test_candidates_are_counted_not_made(spark, no_expansion, name):
    got, want = run(spark, name), oracle(name)
    assert want and [tuple(r) for r in got] == [tuple(float(x) if isinstance(x, Decimal) else x for x in r) for r in want]


def test_each_scheme_runs_without_making_its_candidates(spark, no_expansion):
    got = __spark_entry__.queries()["q_scheme_seconds"](spark, SF).collect()
    assert {r["scheme"]: r["n_found"] for r in got}["all pairs"] == len(oracle("q_all_pairs_match"))
    assert {r["n_found"] for r in got if r["scheme"] in ("plain blocking", "smoothed blocking")} == {len(oracle("q_match_edit"))}


def test_sql_joins_the_equality_with_the_bin(spark, capsys):
    """The only joins on bins have the record beside them."""
    got = __spark_entry__.queries()["q_sql_link"](spark, SF)
    assert rows(got) == oracle("q_sql_link")
    capsys.readouterr()
    got.explain()
    joins = [x for x in capsys.readouterr().out.splitlines() if "Join" in x and "bin#" in x]
    assert joins and all("rec#" in x for x in joins)


def test_overlaps_equal_brute_force(spark):
    rng = random.Random(3)
    sets = {tuple(sorted({"p", "q", *rng.sample("abcdefgh", rng.randint(0, 6))})) for _ in range(60)}
    got = rows(relops.overlaps(spark.createDataFrame([(list(x),) for x in sets], "own array<string>"), "own", 4))
    want = sorted((list(x), list(y), n) for x in sets for y in sets if (n := len({*x} & {*y})) >= 4)
    assert [(list(x), list(y), n) for x, y, n in got] == want and want


def test_suppliers_with_one_name_and_keys_that_come_twice(spark, tmp_path):
    names = ["Supplier#000000123", "Supplier#000000123", "Supplier#000000124", "Supplier#777", "short", None, "Supplier#000000912", "Supplier#000000123"]
    data = [*enumerate(names), (1, "Supplier#000000124"), (2, "Supplier#000000124")]
    spark.createDataFrame(data, "s_suppkey long, s_name string").coalesce(1).write.parquet(f"{tmp_path}/supplier.parquet")
    sql = __spark_entry__.oracle_sql()["q_gram_overlap"]
    con = duckdb.connect()
    con.execute(f"CREATE VIEW supplier AS SELECT * FROM '{tmp_path}/supplier.parquet/*.parquet'")
    assert run(spark, "q_gram_overlap", tmp_path) == sorted(con.execute(sql).fetchall())


def test_streams_join_on_spans_of_time(spark, capsys):
    """Rows of one bin that are far apart never meet; those at the very bound do, on either side of 1970."""
    p = LinkParams(t=1, d=2, l=4)
    at = [0, 600, 601, 1199, 1200, 2399, 2400, 2401, 3600, -1, -600, -601, -2400, 100_000, 100_600]
    a, b = (spark.createDataFrame([(i, "same", t) for i, t in enumerate(x)], "rid long, rec string, s long").select("rid", "rec", F.timestamp_seconds("s").alias("ts")) for x in (at, at[::-1]))
    got = streams.matched(a, b, p, "10 minutes", "30 days")
    assert rows(got) == sorted((i, j, r) for i, x in enumerate(at) for j, y in enumerate(at[::-1]) for r in range(2) if abs(x - y) <= 600)
    capsys.readouterr()
    got.explain()
    assert any("Join" in x and "span_a#" in x for x in capsys.readouterr().out.splitlines())


@pytest.mark.parametrize("table,budget", [*[("customer", x) for x in (-1, 0, 40, 300, 5000, 10**12)], ("part", 300), ("part", 5000)])
def test_size_search_takes_few_jobs_and_finds_the_largest(spark, monkeypatch, table, budget):
    p = LinkParams(t=1, d=2, l=8)
    parties = [x.cache() for x in snapshots(spark, SF, table)]
    jobs = []
    real = families.bin_sizes
    monkeypatch.setattr(families, "bin_sizes", lambda x: jobs.append(1) or real(x))
    got = {r["size"]: r for r in measured.size_search(spark, SF, table, p, budget).collect()}
    assert not jobs  # one aggregate has many sizes; a job for each size and party filled the driver
    binned = [sorted((r["rid"], r["dup"], r["bin"]) for r in families.block(x, p).collect()) for x in parties]
    n = [len(x) // 2 for x in binned]

    def cost(k):
        sigma = [max(1, -(-min(k, m) // p.l)) for m in n]
        held = [Counter((d, b) for _, d, b in x[: 2 * min(k, m)]) for x, m in zip(binned, n)]
        return sum(-(-held[0][c] // sigma[0]) * -(-held[1][c] // sigma[1]) for c in held[0]) * sigma[0] * sigma[1]

    whole = max(n)
    best = max([k for k in range(1, whole + 1) if cost(k) <= budget], default=0)
    for size, k in (("eighth", whole // 8), ("half", whole // 2), ("whole", whole), ("largest within", best)):
        assert (got[size]["n_a"], got[size]["n_b"], got[size]["c"]) == (min(k, n[0]), min(k, n[1]), cost(k)), size


def test_sums_of_contexts_come_packed(spark, monkeypatch):
    docs = table(spark, SF, "documents")
    frame, got = type(docs), []
    real = frame.collect
    monkeypatch.setattr(frame, "collect", lambda self: got.extend(out := real(self)) or out)
    sums, counts = quality.context_sums(docs)
    size = sum(len(r["block"]) for r in got)
    assert counts.sum() > 0 and 0 < size < sums.nbytes / 3


@pytest.mark.parametrize("block", [2048, 3])
def test_alike_records_are_compared_by_blocks(spark, no_expansion, monkeypatch, block):
    monkeypatch.setattr(compare, "BLOCK", block)
    want = oracle("q_match_jaccard")
    assert want and run(spark, "q_match_jaccard") == want


def test_short_texts_and_bounds_by_blocks(spark):
    """Similarities just at the bound count; empty texts are alike, null ones are not."""
    names = ["", "a", "ab", "abcdef", "abcdefg", "abcdefgh", "bcdefgh", None, "aaaa", "aa"]
    a, b = (spark.createDataFrame(list(enumerate(x)), "rid long, rec string") for x in (names, names[::-1]))
    p = LinkParams(t=1, d=1, l=1)
    m = compare.jaccard(0.75)
    pairs = a.select(F.col("rid").alias("rid_a")).crossJoin(b.select(F.col("rid").alias("rid_b")))
    want = [x for x in rows(compare.compare(pairs, a, b, m)) if names[x[0]] is not None and names[::-1][x[1]] is not None]
    assert rows(compare.matched(*[families.block(x, p) for x in (a, b)], a, b, m)) == want and len(want) > 12


@pytest.mark.parametrize("name", KEYED)
def test_keys_join_alone(spark, monkeypatch, tmp_path, name):
    """No bins are written or multiplied; records that come thrice, some of them under one key, are all there."""

    def refuse(*_):
        raise AssertionError("bins are written")

    monkeypatch.setattr(core, "_prepared", refuse)
    one = table(spark, SF, "customer")
    copies = [one.withColumn("c_custkey", (F.col("c_custkey") + k).cast(one.schema["c_custkey"].dataType)) for k in (0, 600, 600)]
    copies[0].union(copies[1]).union(copies[2]).coalesce(1).write.parquet(f"{tmp_path}/customer.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW customer AS SELECT * FROM '{tmp_path}/customer.parquet/*.parquet'")
    con.execute("CREATE VIEW supplier AS SELECT 1")
    want = con.execute(__spark_entry__.oracle_sql()[name]).fetchall()
    got = __spark_entry__.queries()[name](spark, str(tmp_path))
    assert want and rows(got) == sorted(want)


@pytest.mark.parametrize("block", [2048, 5])
def test_vectors_are_compared_by_blocks(spark, monkeypatch, capsys, block):
    """Cosines just at the bound, vectors that are zero, null, not finite, huge or of another length, and ids that come twice."""
    monkeypatch.setattr(compare, "VECTORS", block)
    rng = random.Random(block)
    nan, inf = float("nan"), float("inf")
    odd = [None, [], [0.0] * 3, [None, 1.0, 1.0], [nan, 1.0, 1.0], [inf, 1.0, 0.0], [-inf, inf, 1.0], [1e30, 2e30, 0.0], [1e-30, 1e-30, 0.0], [1.0, 1.0], [3.0, 4.0, 0.0], [0.6, 0.8, 0.0], [1.0, 0.0, 0.0], [2.0, 0.0, 0.0]]
    sides = []
    for k in (0, 1):
        vecs = odd + [[float(rng.randint(-3, 3)) for _ in range(3)] for _ in range(60)]
        data = [(2 * i + k, v, rng.choice([0, 0, 1, None])) for i, v in enumerate(vecs)]
        sides.append(spark.createDataFrame([*data, *data[-3:]], "rid long, vec array<float>, label int"))
    a, b = sides
    for tau in (0.6, 0.0, 1.0):
        left, right = (x.select(F.col("rid").alias(f"rid_{c}"), F.col("vec").alias(f"vec_{c}"), "label") for x, c in ((a, "a"), (b, "b")))
        want = rows(left.join(right, "label").where(compare.cosine(tau).predicate()).select("rid_a", "rid_b"))
        assert rows(compare.near_vectors(a, b, tau)) == want and len(want) > 20
    capsys.readouterr()
    __spark_entry__.queries()["q_match_cosine"](spark, SF).explain()
    assert "FlatMapCoGroupsInPandas" in capsys.readouterr().out


def test_size_search_keeps_rows_with_the_executors(spark, monkeypatch):
    """Bins are not written a row each, and a job's plan does not widen with the sizes that it looks at."""

    def refuse(*_, **__):
        raise AssertionError("a row for each bin")

    p = LinkParams(t=1, d=2, l=8)
    monkeypatch.setattr(families, "block", refuse)
    got = measured.size_search(spark, SF, "part", p, 300).collect()
    assert len(got) == 5 and got[-1]["c"] <= 300


def test_first_common_pairs_are_told_by_compiled_code(spark, capsys):
    """Each pair once, a repetition that one record lacks included, and no function that is run through for each pair."""
    p = LinkParams(t=1, d=3, l=3)
    a, b = (spark.createDataFrame([(i, f"{k}{i * 7 % 13}") for i in range(20)], "rid long, rec string") for k in "xy")
    binned = [families.block(x, p).where("rid != 4 or dup != 1") for x in (a, b)]
    own = [{(r["rid"], r["dup"], r["bin"]) for r in x.collect()} for x in binned]
    got = compare.first_common(*binned)
    assert rows(got) == sorted({(i, j) for i, r, x in own[0] for j, s, y in own[1] if (r, x) == (s, y)}) and rows(got)
    assert compare.first_common(binned[0].where("false"), binned[1]).count() == 0
    capsys.readouterr()
    got.explain()
    plan = capsys.readouterr().out
    assert "Join" in plan and "lambda" not in plan


@pytest.mark.parametrize("block", [2048, 7])
def test_pairs_of_a_bin_are_dealt_out(spark, monkeypatch, block):
    """No task has all pairs of a full bin, whatever the sizes of blocks and tiles; an id that comes twice meets twice."""

    def refuse(*_):
        raise AssertionError("smoothed bins are made")

    monkeypatch.setattr(measured, "_prepared", refuse)
    for name, k in (("BLOCK", block), ("TILE_A", 3), ("TILE_B", 4), ("TASK", 500)):
        monkeypatch.setattr(baselines, name, k, raising=False)
    want = oracle("q_plain_blocking")
    assert want and run(spark, "q_plain_blocking") == want
    sides = [[(i % 190, 0, 5) for i in range(200)] + [(7, 1, 2)], [(i, 0, 5) for i in range(100)] + [(i, 1, k) for i, k in ((1, 2), (2, 3), (1, 2))]]
    a, b = (spark.createDataFrame(x, "rid long, dup int, bin int") for x in sides)
    got = baselines.plain_blocking(a, b)
    assert rows(got) == sorted((r, i, j) for i, r, x in sides[0] for j, s, y in sides[1] if (r, x) == (s, y))
    if block == 7:
        shares = [r["count"] for r in got.groupBy(F.spark_partition_id().alias("p")).count().collect()]
        assert len(shares) > 8 and max(shares) < sum(shares) / 4
    assert baselines.plain_blocking(a.where("false"), b).count() == 0
