"""Streams over files, run to their end (availableNow) and compared with the batch result. In production the same plans take
any source; state is bounded by the watermark."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from oblink.functions import grams
from oblink.operators import families, smoothing
from oblink.operators.compare import Matcher
from oblink.plans.params import LinkParams
from oblink.sources.tables import new_folder, table


def _folder(spark: SparkSession) -> str:
    return new_folder(spark, "stream")


def source(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table's files as a stream."""
    schema = table(spark, sf_dir, name).schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").option("maxFilesPerTrigger", 1).parquet(sf_dir)


def _complete(df: DataFrame, spark: SparkSession) -> DataFrame:
    """The last state of a stream whose result is complete with every batch."""
    path = _folder(spark)

    def put(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/out")

    df.writeStream.outputMode("complete").foreachBatch(put).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{path}/out")


def _appended(df: DataFrame, spark: SparkSession, each: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    path = _folder(spark)

    def put(batch: DataFrame, _: int) -> None:
        (each(batch) if each else batch).write.mode("append").parquet(f"{path}/out")

    df.writeStream.outputMode("append").foreachBatch(put).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{path}/out")


def timed(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def windowed(spark: SparkSession, sf_dir: str, length: str, slide: str | None) -> DataFrame:
    e = timed(source(spark, sf_dir, "events"))
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return _complete(e.groupBy(w, "event_type").agg(F.count("*").alias("n")), spark).select(F.unix_timestamp("window.start").alias("start_s"), "event_type", "n")


def sessions(spark: SparkSession, sf_dir: str, gap: str) -> DataFrame:
    e = timed(source(spark, sf_dir, "events"))
    out = e.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return _complete(out, spark).select("user_id", F.unix_timestamp("session_window.start").alias("start_s"), "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First event of each user and type within the watermark, then counted."""
    e = timed(source(spark, sf_dir, "events"), "3650 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return _appended(e.select("user_id", "event_type"), spark).groupBy("event_type").agg(F.count("*").alias("users"))


def _as_stream(spark: SparkSession, df: DataFrame, files: int = 3) -> DataFrame:
    path = f"{_folder(spark)}/in"
    df.repartition(files, "rid").write.parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def linked(spark: SparkSession, moving: DataFrame, prepared: DataFrame, p: LinkParams, matcher: Matcher) -> DataFrame:
    """A stream of records against a prepared party: blocking is a projection, the join is stream-static on (dup, bin)."""
    bb = families.block(prepared, p).withColumnRenamed("rid", "rid_b")
    right = bb.join(prepared.select(F.col("rid").alias("rid_b"), *[F.col(n).alias(f"{n}_b") for n in matcher.needs]), "rid_b")
    s = _as_stream(spark, moving)
    left = s.select(F.col("rid").alias("rid_a"), *[F.col(n).alias(f"{n}_a") for n in matcher.needs], F.posexplode(grams.bins(F.col("rec"), p.n_gram, p.t, p.d, p.l, p.seed)).alias("dup", "bin"))
    hits = left.join(right, ["dup", "bin"]).where(matcher.predicate()).select("rid_a", "rid_b")
    return _appended(hits, spark).distinct()


def smoothed_batches(spark: SparkSession, records: DataFrame, p: LinkParams, party: int = 0) -> DataFrame:
    """Each micro-batch smoothed with its own size: (batch shapes). Leakage adds up over batches."""
    def shape(batch: DataFrame) -> DataFrame:
        bins = smoothing.bins_of(families.block(batch, p), batch.count(), p, party)
        return bins.agg(F.count("*").alias("bins"), F.sum(F.col("real_cnt") + F.col("pad_cnt")).alias("slots"))

    return _appended(_as_stream(spark, records), spark, shape)


def bin_counts(spark: SparkSession, records: DataFrame, p: LinkParams) -> DataFrame:
    """Running bin sizes of a stream of records: state is one count for each (dup, bin), bounded by d l."""
    s = _as_stream(spark, records)
    return _complete(families.block(s, p).groupBy("dup", "bin").agg(F.count("*").alias("cnt")), spark)


def overfull(spark: SparkSession, records: DataFrame, p: LinkParams, sigma: int) -> DataFrame:
    """(dup, bin) of the bins that a stream of records fills beyond a capacity, each at the moment that it does. State is one
    count for each bin, kept by a function of our own."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        before = state.get[0] if state.exists else 0
        now = before + sum(len(x) for x in batches)
        state.update((now,))
        if before <= sigma < now:
            yield pd.DataFrame({"dup": [key[0]], "bin": [key[1]]})

    s = families.block(_as_stream(spark, records), p)
    out = s.groupBy("dup", "bin").applyInPandasWithState(step, "dup int, bin int", "n long", "append", GroupStateTimeout.NoTimeout)
    return _appended(out, spark)


def lateness(spark: SparkSession, sf_dir: str, delay: str = "1 hour") -> DataFrame:
    """(event_type, on_time, late): rows below the watermark are counted, not lost without notice. The newer half of the events
    comes first, so that the older half is late as far as the delay tells."""
    events = table(spark, sf_dir, "events").select("event_type", F.col("ts").cast("timestamp").alias("ts"))
    middle = events.agg(F.expr("percentile(cast(ts AS DOUBLE), 0.5)")).first()[0] or 0.0
    path = f"{_folder(spark)}/in"
    for newer in (True, False):
        events.where((F.col("ts").cast("double") >= middle) == newer).coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)  # files are taken in the order of their times, which some stores keep in seconds

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        good, late = state.get if state.exists else (0, 0)
        mark = state.getCurrentWatermarkMs()
        for x in batches:
            old = int((x["ts"].astype("datetime64[us]").astype("int64") // 1000 < mark).sum())
            good, late = good + len(x) - old, late + old
        state.update((good, late))
        yield pd.DataFrame({"event_type": [key[0]], "on_time": [good], "late": [late]})

    s = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path).withWatermark("ts", delay)
    out = s.groupBy("event_type").applyInPandasWithState(step, "event_type string, on_time long, late long", "good long, late long", "update", GroupStateTimeout.NoTimeout)
    place = _folder(spark)

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("append").parquet(f"{place}/out")

    out.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", f"{place}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    last = spark.read.parquet(f"{place}/out").groupBy("event_type").agg(F.max(F.struct("_batch", "on_time", "late")).alias("x"))
    return last.select("event_type", "x.on_time", "x.late")


def both_streamed(spark: SparkSession, a: DataFrame, b: DataFrame, p: LinkParams, within: str, delay: str) -> DataFrame:
    """matched() of two tables (rid, rec, ts) that come as streams."""
    return _appended(matched(_as_stream(spark, a), _as_stream(spark, b), p, within, delay), spark)


def matched(left: DataFrame, right: DataFrame, p: LinkParams, within: str = "1 hour", delay: str | None = None) -> DataFrame:
    """Two streams (rid, rec, ts): pairs that share a bin and are at most `within` apart. State goes with the watermarks, which
    wait `delay` for late rows."""
    def binned(x: DataFrame, c: str) -> DataFrame:
        own = grams.bins(F.col("rec"), p.n_gram, p.t, p.d, p.l, p.seed)
        return x.withWatermark("ts", delay or within).select(F.col("rid").alias(f"rid_{c}"), F.col("ts").alias(f"ts_{c}"), F.posexplode(own).alias(f"dup_{c}", f"bin_{c}"))

    # Spans of time join too, so a row meets those of its bin and span: the left one is in each that its partners can be in.
    span = f"4 * unix_micros(timestamp_seconds(0) + INTERVAL {within})"
    a = binned(left, "a").withColumn("span_a", F.expr(f"explode(sequence(floor(unix_micros(ts_a - INTERVAL {within}) / ({span})), floor(unix_micros(ts_a + INTERVAL {within}) / ({span}))))"))
    b = binned(right, "b").withColumn("span_b", F.expr(f"floor(unix_micros(ts_b) / ({span}))"))
    near = F.expr(f"dup_a = dup_b AND bin_a = bin_b AND span_a = span_b AND ts_b BETWEEN ts_a - INTERVAL {within} AND ts_a + INTERVAL {within}")
    return a.join(b, near).select("rid_a", "rid_b", F.col("dup_a").alias("dup"))
