"""The corpus pipeline: five stages, each on all that the one before it kept.

Every stage but the last returns the columns of documents. Rows without doc_id are documents like others, and so are rows
that share one: near-duplicate removal tells them apart by their texts, keeps one of several that are near copies, and one of
several rows with the same id and text (the least by its other columns). Only rows whose decision may change them are joined;
a bit table of fixed size tells the others apart first.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from oblink.llm import jaccard_join, packing, positional_index, suffix_trees, toxicity
from oblink.llm.shared import drop_stored, release, stored, table
from oblink.llm.sketch import split_by
from oblink.session import ship

#: Columns of our own beside those of documents.
NAME, OWN, GONE, TEXT_SUM, KEPT = "_pipeline_name", "_pipeline_own", "_pipeline_gone", "_pipeline_sum", "_pipeline_kept"

ORACLE_SQL = None  # tokens, dictionaries and the join's components are beyond SQL; tests hold run() against brute force


def _key():
    return suffix_trees.key_of(F.col("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the compression-distance classifier rejects go."""
    ship(spark)
    return toxicity.accepted(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def _named(docs: DataFrame) -> DataFrame:
    """docs with a name: doc_id, or where that is null or repeated a negative hash of it and the text."""
    hashed = -F.abs(F.xxhash64("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")))) - 1
    often = stored(docs.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select(F.col("doc_id").cast("long").alias(OWN)), "often")
    if often.isEmpty():
        return docs.withColumn(NAME, F.when(F.col("doc_id").isNull(), hashed).otherwise(F.col("doc_id").cast("long")))
    rest, some = split_by(docs, F.coalesce(F.col("doc_id").cast("long"), F.lit(0)), often)
    rest = rest.withColumn(NAME, F.when(F.col("doc_id").isNull(), hashed).otherwise(F.col("doc_id").cast("long")))
    both = some.join(often, F.col("doc_id") == F.col(OWN), "left")
    return rest.union(both.withColumn(NAME, F.when(F.col("doc_id").isNull() | F.col(OWN).isNotNull(), hashed).otherwise(F.col("doc_id").cast("long"))).drop(OWN))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents, the one with the smallest name stays."""
    ship(spark)
    named = _named(docs)
    found = stored(jaccard_join.join(named, id_col=NAME), "groups")
    gone = found.where("component_id <> doc_id").select("doc_id").distinct()
    often = found.groupBy("doc_id").count().where("count > 1").select("doc_id")
    touched = stored(gone.select(F.col("doc_id").alias(OWN), F.lit(True).alias(GONE)).union(often.join(gone, "doc_id", "left_anti").select("doc_id", F.lit(False))), "touched")
    drop_stored(found)
    rest, some = split_by(named, F.col(NAME), touched.select(OWN))
    both = some.join(touched, F.col(NAME) == F.col(OWN), "left")
    stay = both.where(F.col(GONE).isNull()).select(*docs.columns)
    # Rows with one name have one text; their least is found before anything is moved.
    once = both.where(~F.col(GONE)).groupBy(NAME).agg(F.min(F.struct(*docs.columns)).alias(OWN)).select(F.col(f"{OWN}.*"))
    return rest.select(*docs.columns).union(stay).union(once)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words inside repeated windows are cut out of the texts; what is left is joined by single spaces."""
    ship(spark)
    every, changed = suffix_trees.cut_texts(docs)
    changed = stored(changed.dropDuplicates(["doc_id", "th"]).select(F.col("doc_id").alias(OWN), F.col("th").alias(TEXT_SUM), F.col("kept").alias(KEPT)), "changed")
    drop_stored(every)
    rest, some = split_by(docs, _key(), changed.select(OWN).distinct())
    same = (_key() == F.col(OWN)) & (F.crc32(F.encode(F.coalesce(F.col("text").cast("string"), F.lit("")), "utf-8")) == F.col(TEXT_SUM))
    both = some.join(changed, same, "left")
    cut = {"text": F.coalesce(KEPT, "text")}
    if "n_chars" in docs.columns:
        cut["n_chars"] = F.when(F.col(KEPT).isNull(), F.col("n_chars")).otherwise(F.length(KEPT)).cast(docs.schema["n_chars"].dataType)
    return rest.union(both.withColumns(cut).select(*docs.columns))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of a benchmark item go."""
    ship(spark)
    named = _named(docs)
    found = positional_index.decontaminate(named.select(F.col(NAME).alias("doc_id"), "text"), table(spark, sf_dir, "benchmark"))
    hit = stored(found.where(F.size("hit") > 0).select(F.col("doc_id").alias(OWN)).distinct(), "contaminated")
    drop_stored(found)
    rest, some = split_by(named, F.col(NAME), hit)
    return rest.union(some.join(hit, F.col(NAME) == F.col(OWN), "left_anti")).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What is left, as token sequences of at most 1024."""
    ship(spark)
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("jaccard join", drop_near_copies),
    ("substring dedup", cut_repeats),
    ("decontamination", drop_contaminated),
    ("packing", pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        after = stored(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        drop_stored(docs)
        docs = after
        release(spark)
    return STAGES[-1][1](spark, docs, sf_dir)
