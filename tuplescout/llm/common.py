"""Helpers shared by the corpus operators."""

from __future__ import annotations

import gc

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplescout.session import BROADCAST_BYTES, shared_folder, shared_path, stored

__all__ = ["WORD", "cut", "freed", "only", "rows_of", "shared_path", "small_batches", "steady", "table", "unused", "whole_text"]

#: Words are runs of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: Rows go to Python's workers in batches of about so many bytes.
BATCH_BYTES = 4 << 20


def small_batches(spark: SparkSession) -> None:
    """Bounds the bytes of the batches that plans run from now on give to Python, where the session sets no bound itself.

    Spark's own bound is 10,000 rows or 64 MB: both ends of each task hold that, as often as it is copied."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(name, None) is None:
        spark.conf.set(name, BATCH_BYTES)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cut(df: DataFrame) -> DataFrame:
    """Ends the lineage in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def freed(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of plans that nobody holds any more; else they stay until the driver's heap is full."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def only(df: DataFrame, places: DataFrame, name: str) -> DataFrame:
    """Rows of df whose place (a long, in the column `name`) is the uid of a row of places.

    64 places are one broadcast row, so df isn't shuffled; above BROADCAST_BYTES of these rows the two are joined."""
    own, bits, bit = unused(df, "own"), unused(df, "bits"), F.col("uid").bitwiseAND(63).cast("int")
    words = cut(places.groupBy(F.shiftright("uid", 6).alias(own)).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), bit)).alias(bits)))
    if words.count() * 32 > BROADCAST_BYTES:
        return df.join(places.select(F.col("uid").alias(name)), name, "left_semi").select(*df.columns)
    at = F.call_function("shiftright", F.col(bits), F.col(name).bitwiseAND(63).cast("int"))
    return df.withColumn(own, F.shiftright(name, 6)).join(F.broadcast(words), own).where(at.bitwiseAND(1) == 1).select(*df.columns)


def unused(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have."""
    while name.lower() in {c.lower() for c in df.columns}:
        name += "_"
    return name


def whole_text(name: str = "text") -> Column:
    """The text, with null as the empty text."""
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def steady(docs: DataFrame) -> DataFrame:
    """docs itself if each run of it reads the same rows in the same places (a scan of files, columns and filters on
    top); any other plan is written once, since a repeated shuffle may deal its rows out anew."""
    node = docs._jdf.queryExecution().optimizedPlan()
    while node.nodeName() in ("Project", "Filter"):
        node = node.children().head()
    if node.nodeName() not in ("LogicalRelation", "RelationV2", "DataSourceV2ScanRelation") and not node.nodeName().startswith("Relation "):
        return stored(docs, "rows")[0]
    spark = docs.sparkSession
    if spark.conf.get("spark.sql.files.minPartitionNum", None) is None:
        # files are split the same way for the whole session, however many executors there are when a job is planned
        spark.conf.set("spark.sql.files.minPartitionNum", spark.sparkContext.defaultParallelism)
    return docs


def rows_of(docs: DataFrame, *extra: str) -> DataFrame:
    """doc_id, text (null as empty), extra columns, and uid, which tells repeated rows and null ids apart.

    uid follows from the place of a row in the input's files, so a repeated read gives the same one."""
    return steady(docs).select("doc_id", whole_text().alias("text"), *extra, F.monotonically_increasing_id().alias("uid"))
