"""Triples from files: Parquet, CSV or TSV, JSON lines, N-Triples-like text; and a Python data source for SQL."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

SCHEMA = "subj string, prop string, obj string"
LINE = r"^\s*<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|\"([^\"]*)\")\s*\.\s*$"


def triples(spark: SparkSession, path: str, kind: str, on_bad: str = "drop_and_count") -> tuple[DataFrame, DataFrame]:
    """(rows, bad): triples and what could not be read as one, as text. kind: parquet, csv, tsv, json, nt.

    on_bad: drop_and_count gives both; fail raises where there is a bad row."""
    if kind == "parquet":
        found = spark.read.parquet(path).select("subj", "prop", "obj").withColumn("raw", F.to_json(F.struct("subj", "prop", "obj")))
    elif kind in ("csv", "tsv", "json"):
        reader = spark.read.schema(SCHEMA + ", raw string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "raw")
        found = reader.json(path) if kind == "json" else reader.option("sep", "," if kind == "csv" else "\t").csv(path)
        found = found.withColumn("raw", F.coalesce("raw", F.to_json(F.struct("subj", "prop", "obj"))))
    elif kind == "nt":
        text = spark.read.text(path).where(~F.col("value").rlike(r"^\s*(#.*)?$"))
        part = lambda k: F.nullif(F.regexp_extract("value", LINE, k), F.lit(""))
        found = text.select(part(1).alias("subj"), part(2).alias("prop"), F.coalesce(part(3), part(4)).alias("obj"), F.col("value").alias("raw"))
    else:
        raise ValueError(kind)
    whole = F.col("subj").isNotNull() & F.col("prop").isNotNull() & F.col("obj").isNotNull()
    bad = found.where(~whole).select("raw")
    if on_bad == "fail" and not bad.isEmpty():
        raise ValueError(f"not a triple: {bad.first()[0]}")
    return found.where(whole).select("subj", "prop", "obj"), bad


class _Lines(DataSourceReader):
    def __init__(self, options: dict):
        self.paths = options.get("path", "").split(",")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(p) for p in self.paths]

    def read(self, partition: InputPartition):
        with open(partition.value, encoding="utf-8") as f:
            for line in f:
                if m := re.match(LINE, line):
                    yield m[1], m[2], m[3] if m[3] is not None else m[4]


class TripleDataSource(DataSource):
    """spark.read.format("triples").load(path): lines <subj> <prop> <obj> . of files that every executor can open."""

    @classmethod
    def name(cls) -> str:
        return "triples"

    def schema(self) -> str | StructType:
        return SCHEMA

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Lines(dict(self.options))


def write_ranking(ranking: DataFrame, path: str, kind: str = "parquet") -> None:
    """At most k rows, so one file."""
    getattr(ranking.coalesce(1).write.mode("overwrite"), kind)(path)
