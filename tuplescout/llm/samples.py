"""Bounded samples of labelled and unlabelled texts for training."""

from __future__ import annotations

from collections import Counter
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F

from tuplescout.llm.common import whole_text
from tuplescout.session import dropped, stored


def fold(modulus: int) -> Column:
    """crc32 of the id as text, by the modulus; rows with a null id fall into fold 0."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % modulus, F.lit(0))


def labelled(labels: DataFrame, flag: str, learn: Column) -> DataFrame:
    """One row (doc_id, y) for each labelled id that may be learnt from; of clashing labels the larger counts."""
    known = labels.select("doc_id", F.col(flag).cast("int").alias("y")).where(F.col("doc_id").isNotNull() & F.col("y").isin(0, 1) & learn)
    return known.groupBy("doc_id").agg(F.max("y").alias("y"))


def drawn(ids: DataFrame, most: int) -> DataFrame:
    """At most so many ids, the first by a hash of the id."""
    return ids.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)


def texts_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """The rows of ids (bounded by `drawn`, so they are broadcast) with one text each."""
    found = docs.select("doc_id", whole_text().alias("text")).join(F.broadcast(ids), "doc_id")
    return found.groupBy(*ids.columns).agg(F.min("text").alias("text"))


def gathered(rows: DataFrame, kind: str, column: str, most_bytes: int) -> list[Row]:
    """The rows of a sample (doc_id, kind, column) on the driver, by kind and a hash of the id: whole rows, until a
    kind's rows hold most_bytes bytes. The sample is written once, and only sizes are looked at before the choice."""
    kept, order = stored(rows, "sample")[0], F.xxhash64("doc_id")
    sizes = kept.select(kind, order.alias("place"), F.octet_length(column).alias("bytes")).collect()  # a row a sample
    last, total = {}, Counter()
    for r in sorted(sizes, key=lambda r: r["place"]):
        if total[r[kind]] < most_bytes:
            last[r[kind]] = r["place"]
        total[r[kind]] += r["bytes"]
    first = reduce(or_, ((F.col(kind) == k) & (order <= place) for k, place in last.items()), F.lit(False))
    found = kept.where(first).orderBy(kind, order, "doc_id").collect()
    dropped(kept)
    return found
