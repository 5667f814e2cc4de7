"""Sinks, sources and relational helpers that queries with oracles don't reach."""

import pytest
from pyspark.sql import functions as F

from oblink.operators import families, relops, smoothing
from oblink.plans import planner, sqlfront
from oblink.plans.params import SMALL
from oblink.sources.tables import bucketed, snapshots, write_slots

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_round_trips(spark, tmp_path, kind):
    a, _ = snapshots(spark, SF, "customer")
    path = f"{tmp_path}/{kind}"
    a.write.format(kind).option("header", True).save(path)
    back = spark.read.schema(a.schema).format(kind).option("header", True).load(path)
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, a.collect()))


def test_slots_are_partitioned_and_pruned(spark, tmp_path, capsys):
    a, _ = snapshots(spark, SF, "customer")
    p = SMALL.but(d=4, l=16)
    binned = families.block(a, p)
    bins = smoothing.bins_of(binned, a.count(), p, 0)
    write_slots(smoothing.slots_of(binned, bins, smoothing.capacity(a.count(), p.l), p.seed), f"{tmp_path}/slots")
    some = spark.read.parquet(f"{tmp_path}/slots").where("dup < 2")
    assert some.count() == 2 * a.count()
    some.explain()
    assert "PartitionFilters: [isnotnull(dup" in capsys.readouterr().out


def test_bucketed_bins_join_without_shuffle(spark, capsys):
    rows = spark.range(1000).select((F.col("id") % 4).cast("int").alias("dup"), (F.col("id") % 50).alias("tag"), F.col("id").alias("sbin"))
    bucketed(rows, "oblink_x", 4, "dup", "tag")
    bucketed(rows, "oblink_y", 4, "dup", "tag")
    x, y = spark.table("oblink_x"), spark.table("oblink_y")
    joined = x.hint("merge").join(y, ["dup", "tag"])
    joined.explain()
    assert "Exchange" not in capsys.readouterr().out
    for t in ("oblink_x", "oblink_y"):
        spark.sql(f"DROP TABLE {t}")


def test_scan_is_pruned_and_pushed_down(spark, capsys):
    spark.read.parquet(f"{SF}/orders.parquet").where("o_totalprice > 400000").select("o_orderkey").explain()
    out = capsys.readouterr().out
    assert "GreaterThan(o_totalprice,400000" in out and "o_orderpriority" not in out


def test_band_join_equals_nested_loop(spark):
    x = spark.createDataFrame([(i, (i * 37) % 101) for i in range(60)], "a long, x long")
    y = spark.createDataFrame([(i, (i * 53) % 101 - 20) for i in range(60)], "b long, y long")
    got = relops.band_join(x, y, "x", "y", 7).select("a", "b")
    assert sorted(map(tuple, got.collect())) == sorted((i, j) for i, u in ((r[0], r[1]) for r in x.collect()) for j, v in ((r[0], r[1]) for r in y.collect()) if abs(u - v) <= 7)


def test_sql_functions(spark):
    sqlfront.register(spark)
    assert spark.sql("SELECT obl_hash('ab') AS h, obl_grams('abc', 2) AS g, obl_grams('a', 2) AS s").first() == (25685828, ["ab", "bc"], ["a"])


def test_explain_link(spark):
    a, b = snapshots(spark, SF, "customer")
    assert "comparisons" in planner.explain_link(a, b, SMALL)
