"""Relational operators around the methods: joins with a chosen strategy, interval and as-of joins, aggregates over
several groupings, ranked and running windows, top-k with ties, set operations."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tuplescout.session import small

HINTS = {"broadcast": "broadcast", "hash": "shuffle_hash", "merge": "merge"}


def equi(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", strategy: str | None = None) -> DataFrame:
    """strategy: broadcast (right side is known to be small), hash, merge, or None for the planner's choice."""
    return left.join(right.hint(HINTS[strategy]) if strategy else right, on, how)


def theta(left: DataFrame, right: DataFrame, condition: Column) -> DataFrame:
    """Nested loops over a small right side."""
    return left.join(F.broadcast(right), condition)


def containing(texts: DataFrame, text: str, items: DataFrame, item: str, n_items: int) -> DataFrame:
    """Pairs of a text and an item that stands in it.

    An item's second to fourth word are whole words of any text that holds it, so those three are an equi-join key;
    only items of fewer than five words need nested loops. Items are broadcast within a size, at 1 KB each."""
    words = lambda c: F.split(F.col(c), " ")
    three = lambda c, at: F.concat_ws(" ", F.get(c, at), F.get(c, at + 1), F.get(c, at + 2))
    keyed = items.where(F.size(words(item)) >= 5).withColumn("__k", three(words(item), F.lit(1)))
    grams = texts.withColumn("__w", words(text)).withColumn("__k", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(0), F.greatest(F.size("__w") - 3, F.lit(0))), lambda i: three(F.col("__w"), i))))).drop("__w")
    long = grams.join(small(keyed, n_items, 1024), "__k").where(F.contains(text, F.col(item))).drop("__k")
    short = items.where(F.size(words(item)) < 5)
    return long.unionByName(texts.join(small(short, n_items, 1024), F.contains(text, F.col(item))))


def having(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    return left.join(right, on, "left_semi")


def lacking(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    return left.join(right, on, "left_anti")


def within(left: DataFrame, right: DataFrame, key: str, at: str, right_at: str, seconds: int) -> DataFrame:
    """Pairs with one key whose right time lies in the `seconds` before the left time (both ends in).

    Times fall into buckets of that length, and a pair is in one bucket or neighbours: so it is an equi-join."""
    bucket = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    a = left.withColumn("__b", F.explode(F.array(bucket(at), bucket(at) - 1)))
    b = right.withColumn("__b", bucket(right_at))
    return a.join(b, [key, "__b"]).where((F.col(right_at) <= F.col(at)) & (F.col(right_at) >= F.col(at) - F.make_interval(secs=F.lit(seconds)))).drop("__b")


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: str, tie: str) -> DataFrame:
    """left with `value` of the last right row of its key strictly before it, null if none; rows carry at and tie.

    One pass over the union of both sides by key and time, no join."""
    a = left.withColumns({"__side": F.lit(1), "__v": F.lit(None).cast(right.schema[value].dataType)})
    b = right.select(*[F.col(c) if c in right.columns else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.lit(0).alias("__side"), F.col(value).alias("__v"))
    # strictly before: rows of an equal time don't count, so the frame ends one microsecond earlier
    w = Window.partitionBy(key).orderBy("__t").rangeBetween(Window.unboundedPreceding, -1)
    both = a.unionByName(b).withColumn("__t", F.unix_micros(F.col(at).cast("timestamp")))
    last = F.max(F.when(F.col("__side") == 0, F.struct("__t", tie, "__v"))).over(w)
    return both.withColumn(f"prev_{value}", last["__v"]).where("__side = 1").drop("__side", "__v", "__t")


def multi_agg(df: DataFrame, keys: list[str], kind: str, *aggregates: Column) -> DataFrame:
    """kind: rollup or cube; adds grouping_id."""
    return {"rollup": df.rollup, "cube": df.cube}[kind](*keys).agg(F.grouping_id().alias("gid"), *aggregates)


def ranked(df: DataFrame, by: list[str], order: list, name: str, function: Column) -> DataFrame:
    return df.withColumn(name, function.over(Window.partitionBy(*by).orderBy(*order)))


def running(df: DataFrame, by: list[str], order: list, name: str, value: Column) -> DataFrame:
    return df.withColumn(name, value.over(Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)))


def topk(df: DataFrame, order: list, k: int) -> DataFrame:
    return df.orderBy(*order).limit(k)


def topk_with_ties(df: DataFrame, value: str, k: int) -> DataFrame:
    """Rows whose value is among the k largest, all of equal ones: the k-th value comes from a top-k, not from a sort."""
    least = df.orderBy(F.desc(value)).limit(k).agg(F.min(value).alias("__least"))
    return df.join(F.broadcast(least), F.col(value) >= F.col("__least")).drop("__least")


def topk_per_group(df: DataFrame, by: list[str], order: list, k: int, name: str = "rank") -> DataFrame:
    return ranked(df, by, order, name, F.row_number()).where(F.col(name) <= k)


def union(parts: Iterable[DataFrame], distinct: bool = True) -> DataFrame:
    from functools import reduce

    out = reduce(DataFrame.unionByName, parts)
    return out.distinct() if distinct else out
