"""Mixing sources to target weights.

Every row gets a hash-random key (md5 of its id). Rows are sorted by that key within their source by way of key
ranges: sums over (source, range) give each range its offset, and only the inside of one range is ordered in one
task, so a source with a third of all rows spreads over as many tasks as it has ranges. Prefix sums of sizes then cut
each source at its budget: whole epochs first, then rows in key order, the last one in part.

Null texts have size 0; null sources are one source, sorted last; null ids get the key of the empty string; repeated
rows are separate rows with the same key (ordered by size; the cut among them is by that order); an empty table gives
an empty result. Input columns besides doc_id, source and text are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tuplescout.llm.common import WORD, cut, whole_text

WEIGHTS = (3.0, 1.0, 2.0)
SHARE = 1.5
MOST = 2.0
#: Hex digits of the key that name a range: 4096 ranges a source.
RANGE_DIGITS = 3
#: Tables of sources are broadcast up to this many bytes, at so many a source.
BROADCAST_BYTES, SOURCE_BYTES = 8 << 20, 128


def sized(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.col("source").cast("string").alias("source"),
                       F.regexp_count(whole_text(), F.lit(WORD)).cast("long").alias("size"), F.monotonically_increasing_id().alias("uid"))


#: Rows of a table of sources that one task orders.
ROWS_A_PART = 100_000


def running(rows: DataFrame, n: int, order: list[Column], **sums: Column) -> DataFrame:
    """Adds for each name the sum of its column over all rows that come before in the order, which is total.

    Rows are dealt out by ranges of the order; a task orders one range, and sums over ranges give each its start."""
    by = [c.alias(f"_o{k}") for k, c in enumerate(order)]
    keys = [f"_o{k}" for k in range(len(order))]
    dealt = cut(rows.select("*", *by).repartitionByRange(max(1, -(-n // ROWS_A_PART)), *keys).withColumn("_part", F.spark_partition_id()))
    inside = Window.partitionBy("_part").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    per = dealt.groupBy("_part").agg(*[F.sum(c).alias(f"_{k}") for k, c in sums.items()])  # one row a range
    upto = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    per = per.select("_part", *[F.coalesce(F.sum(f"_{k}").over(upto), F.lit(0)).alias(f"_{k}") for k in sums])
    out = dealt.withColumns({k: F.coalesce(F.sum(c).over(inside), F.lit(0)) for k, c in sums.items()}).join(per, "_part")
    return out.withColumns({k: F.col(k) + F.col(f"_{k}") for k in sums}).drop("_part", *keys, *[f"_{k}" for k in sums])


def targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, most: float = MOST) -> tuple[DataFrame, int]:
    """source, source_size, target: the share of all sizes dealt by weight, none above `most` times its own size; and
    how many sources there are.

    Sources fill up in ascending order of size by weight, so the ones at their limit are a head of that order and one
    pass of running sums finds it."""
    per = cut(sizes.groupBy("source").agg(F.sum("size").alias("source_size")))
    n, everything = per.agg(F.count(F.lit(1)), F.sum("source_size")).first()
    by_name = [F.col("source").isNull(), F.col("source")]
    per = running(per, n, by_name, no=F.lit(1))
    per = cut(per.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.col("no") % len(weights) + 1).cast("int"))).drop("no"))
    all_weights = per.agg(F.sum("weight")).first()[0] or 0.0
    need = F.col("source_size") / F.col("weight")
    per = running(per, n, [need, *by_name], full=F.col("source_size"), full_weight=F.col("weight"))
    left, open_ = F.lit(share) * F.lit(everything or 0) - F.lit(most) * F.col("full"), F.lit(all_weights) - F.col("full_weight")
    per = cut(per.withColumn("level", F.when(most * F.col("source_size") * open_ > F.col("weight") * left, left / open_)))
    first = per.where("level is not null").agg(F.min(F.struct(need.alias("need"), *(c.alias(f"o{k}") for k, c in enumerate(by_name)), F.col("level").alias("level")))["level"]).first()[0]
    limit = most * F.col("source_size")
    target = limit if first is None else F.when(limit <= F.col("weight") * first, limit).otherwise(F.col("weight") * first)
    return per.select("source", "source_size", target.cast("double").alias("target")), n


def mix(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """doc_id, size, source_size, target, taken: words of each row that the mix takes, repeats counted."""
    return mix_rows(docs, weights, share, most).drop("uid")


def mix_rows(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """The same with uid, the place of the row."""
    rows = cut(sized(docs).withColumn("key", F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")))))
    rows = rows.withColumn("range", F.substring("key", 1, RANGE_DIGITS))
    want, n = targets(rows, weights, share, most)
    want = want.withColumnRenamed("source", "want_source")
    if n * SOURCE_BYTES <= BROADCAST_BYTES:
        want = F.broadcast(want)
    ranges = rows.groupBy("source", "range").agg(F.sum("size").alias("held"))
    ranges = ranges.withColumn("offset", F.sum("held").over(Window.partitionBy("source").orderBy("range")) - F.col("held"))
    ranges = ranges.join(want, F.col("source").eqNullSafe(F.col("want_source"))).select(
        F.col("source").alias("in_source"), F.col("range").alias("in_range"), "offset", "source_size", "target")
    inside = Window.partitionBy("source", "range").orderBy("key", "doc_id", "size", "uid").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = rows.withColumn("upto", F.sum("size").over(inside)).join(
        ranges, F.col("source").eqNullSafe(F.col("in_source")) & (F.col("range") == F.col("in_range")))
    return placed.select("doc_id", "size", "source_size", "target",
                         taken(F.col("size"), F.col("source_size"), F.col("target"), F.col("offset") + F.col("upto") - F.col("size")).alias("taken"), "uid")


def taken(size: Column, source_size: Column, target: Column, before: Column) -> Column:
    epochs = F.when(source_size > 0, F.floor(target / source_size)).otherwise(0)
    rest = F.floor(target) - epochs * source_size
    return (epochs * size + F.greatest(F.lit(0), F.least(size, rest - before))).cast("long")


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS k FROM documents),
s AS (SELECT source, CAST(sum(size) AS DOUBLE) AS source_size,
             CASE (row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 WHEN 0 THEN 3.0::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 2.0::DOUBLE END AS w
      FROM d GROUP BY source),
-- whoever is at the limit of its size when the level is computed from the sources that need less per weight
f AS (SELECT *, 1.5::DOUBLE * sum(source_size) OVER () - 2.0::DOUBLE * coalesce(sum(source_size) OVER (ORDER BY source_size / w, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest,
             sum(w) OVER () - coalesce(sum(w) OVER (ORDER BY source_size / w, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS open
      FROM s),
l AS (SELECT min_by(rest / open, source_size / w) AS level FROM f WHERE 2.0::DOUBLE * source_size * open > w * rest),
t AS (SELECT source, source_size, CASE WHEN level IS NULL OR 2.0::DOUBLE * source_size <= w * level THEN 2.0::DOUBLE * source_size ELSE w * level END AS target FROM s, l),
p AS (SELECT d.*, t.source_size, t.target,
             sum(d.size) OVER (PARTITION BY d.source ORDER BY d.k, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - d.size AS before,
             CASE WHEN t.source_size > 0 THEN floor(t.target / t.source_size) ELSE 0 END AS epochs
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, CAST(source_size AS BIGINT) AS source_size, target,
       CAST(epochs * size + greatest(0, least(size, floor(target) - epochs * source_size - before)) AS BIGINT) AS taken
FROM p"""
