"""Scans over ordered rows: as windows, level by level as merged blocks, and in two passes for a cluster.

The running pair of counters is one operator: add them up inside a tag, start anew at the next. On rows sorted by tag the
operator is associative, so blocks can be scanned apart and merged.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from oblink.sources.tables import stored

Row = tuple[int, int, int]  # tag and two counters


def leaf(tag: int, tid: int) -> Row:
    return tag, int(tid == 1), int(tid == 2)


def merge(left: Row, right: Row) -> Row:
    """The counters of the right row as seen after the left one."""
    return (right[0], left[1] + right[1], left[2] + right[2]) if left[0] == right[0] else right


def serial(rows: list[tuple[int, int]]) -> list[Row]:
    """One row after the other; for tests and round counts."""
    out: list[Row] = []
    for tag, tid in rows:
        out.append(merge(out[-1], leaf(tag, tid)) if out else leaf(tag, tid))
    return out


def merged_blocks(rows: list[tuple[int, int]]) -> list[Row]:
    """Blocks of one row, then pairs of neighbouring blocks, until one is left; in each merge all rows of the right block
    see the left block's last row."""
    blocks = [[leaf(*r)] for r in rows]
    while len(blocks) > 1:
        blocks = [a + [merge(a[-1], x) for x in b] for a, b in zip(blocks[::2], [*blocks[1::2], []], strict=False)]
    return blocks[0] if blocks else []


def window(df: DataFrame, seg: list[str], order: list[str]) -> DataFrame:
    """a1 and a2 as running counts inside the segment: one shuffle by segment."""
    w = Window.partitionBy(*seg).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumns({"a1": F.sum((F.col("tid") == 1).cast("long")).over(w), "a2": F.sum((F.col("tid") == 2).cast("long")).over(w)})


def backward(df: DataFrame, seg: list[str]) -> DataFrame:
    """Spreads each segment's last counters to all its rows."""
    w = Window.partitionBy(*seg)
    return df.withColumns({"a1": F.max("a1").over(w), "a2": F.max("a2").over(w)})


def fill_down(df: DataFrame, col: str, seg: list[str], order: list[str]) -> DataFrame:
    w = Window.partitionBy(*seg).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumn(col, F.last(col, ignorenulls=True).over(w))


def positions(df: DataFrame, order: list[str], name: str = "pos") -> DataFrame:
    """Global row numbers from 0 without a one-task window: ranges are dealt out, numbered apart, and shifted by the rows
    before them. The dealt rows are written once, so that counting and numbering see the same ranges."""
    dealt = stored(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()), "ranges")
    counts = dealt.groupBy("_part").count()
    starts = counts.select("_part", (F.sum("count").over(Window.orderBy("_part")) - F.col("count")).alias("_start"))  # a row a range
    ranked = dealt.withColumn("_rank", F.row_number().over(Window.partitionBy("_part").orderBy(*order)) - 1)
    return ranked.join(F.broadcast(starts), "_part").withColumn(name, (F.col("_start") + F.col("_rank")).cast("long")).drop("_part", "_rank", "_start")


def block_merge(df: DataFrame, seg: list[str], order: list[str]) -> DataFrame:
    """The block-merging scan, level by level: in level k each row of an odd block of 2**k rows takes the last row of the
    even block before it, which is one row to be looked up by its position."""
    cur = stored(positions(df, order).withColumns({"a1": (F.col("tid") == 1).cast("long"), "a2": (F.col("tid") == 2).cast("long")}), "scan")
    n, k = cur.count(), 0
    while (1 << k) < n:
        size = 1 << k
        odd = (F.floor(F.col("pos") / size) % 2) == 1
        carry = cur.where((F.col("pos") + 1) % (2 * size) == size).select((F.col("pos") + 1).alias("_at"), *[F.col(c).alias(f"_{c}") for c in (*seg, "a1", "a2")])
        look = cur.withColumn("_need", F.when(odd, F.floor(F.col("pos") / size) * size))
        same = [F.col(f"_{c}").eqNullSafe(F.col(c)) for c in seg]
        hit = F.col("_at").isNotNull()
        for s in same:
            hit = hit & s
        moved = look.join(carry, F.col("_need") == F.col("_at"), "left")
        cur = moved.withColumns({c: F.col(c) + F.when(hit, F.col(f"_{c}")).otherwise(0) for c in ("a1", "a2")}).select(*cur.columns)
        k += 1
        if k % 4 == 0:  # the plan would grow with each level
            cur = stored(cur, "scan")
    return cur


def two_level(df: DataFrame, seg: list[str], order: list[str]) -> DataFrame:
    """Ranges are scanned apart, their last rows (one a range) are merged, and each range takes its carry."""
    dealt = stored(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()).sortWithinPartitions("_part", *order), "ranges")
    names = [*df.columns]
    local = stored(window(dealt, ["_part", *seg], order), "local")
    sums = local.groupBy("_part", *seg).agg(F.max("a1").alias("s1"), F.max("a2").alias("s2"))
    # Only a range's last segment can go on in the next: one row a range.
    last = sums.withColumn("_r", F.row_number().over(Window.partitionBy("_part").orderBy(*[F.col(c).desc() for c in seg]))).where("_r = 1")
    carries: dict[int, tuple] = {}
    before: tuple | None = None
    firsts = {r["_part"]: tuple(r[c] for c in seg) for r in sums.groupBy("_part").agg(*[F.min(F.struct(*seg))[c].alias(c) for c in seg]).collect()}
    for r in sorted(last.collect(), key=lambda r: r["_part"]):
        key = tuple(r[c] for c in seg)
        if before and before[0] == firsts[r["_part"]]:
            carries[r["_part"]] = before
        grown = before if before and before[0] == key and firsts[r["_part"]] == key else (key, 0, 0)
        before = (key, grown[1] + r["s1"], grown[2] + r["s2"])
    rows = [(k, *c[0], c[1], c[2]) for k, c in carries.items()]
    kinds = dict(df.dtypes)
    schema = "_part int, " + ", ".join(f"_{c} {kinds[c]}" for c in seg) + ", _c1 long, _c2 long"
    small = F.broadcast(df.sparkSession.createDataFrame(rows, schema)).withColumnRenamed("_part", "_p")
    on = F.col("_part") == F.col("_p")
    for c in seg:
        on = on & (F.col(c) == F.col(f"_{c}"))
    out = local.join(small, on, "left")
    return out.withColumns({"a1": F.col("a1") + F.coalesce("_c1", F.lit(0)), "a2": F.col("a2") + F.coalesce("_c2", F.lit(0))}).select(*names, "a1", "a2")


def linear(df: DataFrame, order: list[str]) -> DataFrame:
    """The baseline's scan: one row after the other, and so one task. Rows stream through it in batches."""

    def run(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last: Row | None = None
        key: tuple | None = None
        for pdf in it:
            a1, a2 = [], []
            for dup, tag, tid in zip(pdf["dup"], pdf["tag"], pdf["tid"], strict=True):
                own = leaf(0, tid)
                last = merge(last, own) if last is not None and key == (dup, tag) else own
                key = (dup, tag)
                a1.append(last[1])
                a2.append(last[2])
            yield pdf.assign(a1=a1, a2=a2)

    schema = ", ".join(f"{c} {t}" for c, t in df.dtypes) + ", a1 long, a2 long"
    return df.orderBy(*order).coalesce(1).mapInPandas(run, schema)


def before(df: DataFrame, part: list[str], block: Column, order: list[str], amount: Column, name: str) -> DataFrame:
    """Sum of `amount` over the rows before each one in its part. block: a number that rises with the order; blocks are summed
    apart and shifted by the sums of the blocks before, so a part with many rows is many tasks."""
    cut = df.withColumns({"_block": block, "_amount": amount})
    sums = cut.groupBy(*part, "_block").agg(F.sum("_amount").alias("_sum"))
    starts = sums.select(*part, "_block", (F.sum("_sum").over(Window.partitionBy(*part).orderBy("_block")) - F.col("_sum")).alias("_start"))
    inner = F.sum("_amount").over(Window.partitionBy(*part, "_block").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)) - F.col("_amount")
    return cut.withColumn("_inner", inner).join(starts, [*part, "_block"]).withColumn(name, F.col("_start") + F.col("_inner")).drop("_block", "_amount", "_start", "_inner")
