"""Tables of a directory, the two-snapshot parties made of them, and tables written between stages."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stored(df: DataFrame, tag: str) -> DataFrame:
    """df written to the shared folder of the session and read again: it cuts the lineage, and survives lost executors."""
    path = new_folder(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def new_folder(spark: SparkSession, tag: str) -> str:
    """A path in the session's shared folder, which is removed when the driver ends. A folder of our own only where one
    machine is all there is: elsewhere each executor would write to its own disk."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = tempfile.mkdtemp(prefix="oblink-")
        spark.sparkContext.setCheckpointDir(base)
    path = f"{base.rstrip('/')}/oblink-{tag}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


_made: list[tuple[SparkSession, str]] = []


@atexit.register
def _forget() -> None:
    for spark, path in _made:
        try:
            hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)
        except Exception:  # the session may be gone already
            return


def stamp(spark: SparkSession, path: str) -> tuple[int, int]:
    """Bytes and last change of a table's files."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    fs = hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return fs.getContentSummary(hadoop).getLength(), fs.getFileStatus(hadoop).getModificationTime()


def write_slots(slots: DataFrame, path: str) -> None:
    """Hand-over of a party's slots: partitioned by repetition, so that sweeps over repetitions prune."""
    slots.repartition("dup", "tag").sortWithinPartitions("dup", "tag").write.partitionBy("dup").parquet(path)


def bucketed(df: DataFrame, name: str, buckets: int, *keys: str) -> None:
    """A table bucketed by its join keys: one shuffle when written, none for each partner it is joined with."""
    df.write.bucketBy(buckets, *keys).sortBy(*keys).mode("overwrite").saveAsTable(name)


def record_string(df: DataFrame, fields: list[Column], lower: bool = True) -> Column:
    text = F.concat_ws(" ", *[f.cast("string") for f in fields])
    return F.trim(F.lower(text) if lower else text)


def least_keys(df: DataFrame, key: str, k: int) -> DataFrame:
    return df.where(F.col(key).isNotNull()).orderBy(key).limit(k)


#: One edit chosen by the key k at place p: none, delete, transpose with the next, substitute by q.
TYPO = """CASE WHEN length(rec0) < 3 THEN rec0
 WHEN k % 4 = 1 THEN concat(substring(rec0, 1, p - 1), substring(rec0, p + 1))
 WHEN k % 4 = 2 THEN concat(substring(rec0, 1, p - 1), substring(rec0, p + 1, 1), substring(rec0, p, 1), substring(rec0, p + 2))
 WHEN k % 4 = 3 THEN concat(substring(rec0, 1, p - 1), 'q', substring(rec0, p + 1)) ELSE rec0 END"""

PLACE = "CASE WHEN length(rec0) < 3 THEN 1 ELSE CAST(1 + (k * 7919) % (length(rec0) - 1) AS INT) END"

#: Record text and key ranges of the two-snapshot parties: (table, key, fields, A's rows, B's rows).
SNAPSHOTS = {
    "customer": ("customer", "c_custkey", "concat_ws(' ', CAST(CAST(substring(c_name, 10) AS BIGINT) AS STRING), CAST(c_nationkey AS STRING), CAST(CAST(round(c_acctbal * 100) AS BIGINT) AS STRING), lower(c_mktsegment))", "k % 200 < 173", "k % 200 >= 27"),
    "part": ("part", "p_partkey", "concat_ws(' ', p_name, substring(p_brand, 7), lower(p_type), CAST(p_size AS STRING), CAST(CAST(round(p_retailprice * 100) AS BIGINT) AS STRING))", "k % 150 < 83", "k % 150 >= 67"),
}


def snapshots(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """(rid, truth_key, rec) of two parties that saw the same entities; the second one's records carry typing errors."""
    source, key, fields, a, b = SNAPSHOTS[name]
    base = table(spark, sf_dir, source).selectExpr(f"CAST({key} AS BIGINT) AS k", f"{fields} AS rec0").where("k IS NOT NULL")
    left = base.where(a).selectExpr("k AS rid", "k AS truth_key", "rec0 AS rec")
    right = base.where(b).selectExpr("k", "rec0", f"{PLACE} AS p").selectExpr("k AS rid", "k AS truth_key", f"{TYPO} AS rec")
    return left, right
