"""Written tables in the shared folder, and small helpers that all operators of the subpackage use."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_written: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; a temporary one only where the session names none."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="oblink-shared-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    path = f"{shared_folder(spark)}/oblink-{tag}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


def stored(df: DataFrame, tag: str) -> DataFrame:
    """df, written as Parquet to the shared folder and read again: later stages survive a lost executor and don't
    compute it twice. The table goes when the driver ends, or with drop_stored()."""
    path = new_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop_path(spark: SparkSession, path: str) -> None:
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


def drop_stored(df: DataFrame) -> None:
    """Removes the tables under df that stored() wrote here, when no result needs them any more."""
    own = {path.rsplit("/", 1)[1] for _, path in _written}
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if path.rsplit("/", 1)[1] in own:
            drop_path(df.sparkSession, path)


def release(spark: SparkSession) -> None:
    """Lets Spark's cleaner remove the shuffle files of plans that nothing refers to any more: what they made is in a
    written table. Without it they stay until the driver's heap happens to be collected."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


@atexit.register
def _forget() -> None:
    for spark, path in _written:
        try:
            drop_path(spark, path)
        except Exception:  # the session may be gone already
            return


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def row_hash(*cols: Column) -> Column:
    """Seeded by nothing but the row: a retried task gives the same value again."""
    return F.xxhash64(*cols)


def for_training(doc_id: str = "doc_id") -> Column:
    """Rows whose labels may be learned from: crc32 of the id as text, mod 3, is not 1."""
    return F.crc32(F.col(doc_id).cast("string")) % 3 != 1


def width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
