"""Finding entities by what a user types, their cards, and the workspace of example tuples."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplescout.functions import ids

#: Entity tables with a name column: kind, table, key column, name column.
NAMED = (("region", "region", "r_regionkey", "r_name"), ("nation", "nation", "n_nationkey", "n_name"), ("customer", "customer", "c_custkey", "c_name"), ("supplier", "supplier", "s_suppkey", "s_name"), ("part", "part", "p_partkey", "p_name"))


def entities(spark, sf_dir: str, kinds: tuple[str, ...] | None = None) -> DataFrame:
    """node (kind:key), kind, name."""
    parts = [spark.read.parquet(f"{sf_dir}/{t}.parquet").select(F.concat(F.lit(k + ":"), F.col(key)).alias("node"), F.lit(k).alias("kind"), F.col(name).alias("name"))
             for k, t, key, name in NAMED if kinds is None or k in kinds]
    return reduce(DataFrame.unionByName, parts)


def tokens(name: Column) -> Column:
    """Lower-case words of a name; anything but letters and digits parts them."""
    return F.array_distinct(F.filter(F.split(F.lower(name), r"[^\p{L}\p{N}]+"), lambda t: t != ""))


def vocabulary(spark, sf_dir: str, graph) -> DataFrame:
    """(node, token) by ids: words of the names of entity tables and of the values that are nodes."""
    parts = [spark.read.parquet(f"{sf_dir}/{t}.parquet").select(ids.packed(k, F.col(key)).alias("node"), F.col(name).alias("name")) for k, t, key, name in NAMED]
    parts.append(graph.names.select("node", F.substring_index("name", ":", -1).alias("name")))
    return reduce(DataFrame.unionByName, parts).select("node", F.explode(tokens(F.col("name"))).alias("token"))


def token_index(names: DataFrame) -> DataFrame:
    """(token, node): sorted by token, it answers prefix searches from few row groups."""
    return names.select(F.explode(tokens(F.col("name"))).alias("token"), "node", "kind", "name")


def write_token_index(names: DataFrame, path: str) -> DataFrame:
    """The index in files by ranges of the token, sorted within: a prefix reads the files and row groups that hold it."""
    index = token_index(names)
    index.repartitionByRange("token", "node").sortWithinPartitions("token", "node").write.mode("overwrite").parquet(path)
    return names.sparkSession.read.schema(index.schema).parquet(path)


def suggest_indexed(index: DataFrame, text: str, limit: int = 10) -> DataFrame:
    """What `suggest` gives, from a token index: a range of tokens for each typed word, then the nodes in all of them."""
    typed = _typed(text)
    if not typed:
        return index.limit(0).select("node", "name")
    last = "\U0010ffff"
    each = [index.where((F.col("token") >= w) & (F.col("token") < w + last)).select("node", "name", F.lit(k).alias("k")) for k, w in enumerate(typed)]
    found = reduce(DataFrame.unionByName, each).groupBy("node", "name").agg(F.count_distinct("k").alias("n")).where(F.col("n") == len(typed))
    return found.orderBy("name", "node").limit(limit).select("node", "name")


def _typed(text: str) -> list[str]:
    return list(dict.fromkeys(t for t in "".join(c.lower() if c.isalnum() else " " for c in text).split() if t))


def suggest(names: DataFrame, text: str, limit: int = 10, degrees: DataFrame | None = None) -> DataFrame:
    """Entities whose names have, for each typed word, a token that starts with it; by degree if given, then name."""
    typed = _typed(text)
    if not typed:
        return names.limit(0).select("node", "name")
    found = names.where(reduce(lambda a, b: a & b, (_starts(w) for w in typed)))
    if degrees is not None:
        found = found.join(degrees.withColumnRenamed("node", "d_node"), F.col("node") == F.col("d_node"), "left")
        return found.orderBy(F.desc_nulls_last("degree"), "name", "node").limit(limit).select("node", "name")
    return found.orderBy("name", "node").limit(limit).select("node", "name")


def _starts(word: str) -> Column:
    return F.exists(tokens(F.col("name")), lambda t: t.startswith(F.lit(word)))


def disambiguate(names: DataFrame, text: str) -> DataFrame:
    """All entities of one name, whatever their kind."""
    return names.where(F.lower("name") == text.strip().lower()).orderBy("kind", "node")


CARDS = {"customer": ("customer", "c_custkey"), "supplier": ("supplier", "s_suppkey"), "part": ("part", "p_partkey"), "nation": ("nation", "n_nationkey"), "region": ("region", "r_regionkey"), "order": ("orders", "o_orderkey")}


def card(spark, sf_dir: str, node: str) -> DataFrame:
    """node, attribute, value: the columns of the row behind an entity."""
    kind, _, key = node.partition(":")
    table, column = CARDS[kind]
    row = spark.read.parquet(f"{sf_dir}/{table}.parquet").where(F.col(column) == int(key))
    pairs = F.array(*[F.struct(F.lit(c).alias("attribute"), F.col(c).cast("string").alias("value")) for c in row.columns])
    return row.select(F.lit(node).alias("node"), F.inline(pairs))


@dataclass(frozen=True)
class Workspace:
    """Example tuples being edited; every change gives a new workspace."""

    graph: object
    tuples: tuple[tuple[str, ...], ...] = field(default=())

    def add(self, *names: str) -> Workspace:
        return Workspace(self.graph, (*self.tuples, tuple(names)))

    def remove(self, index: int) -> Workspace:
        return Workspace(self.graph, self.tuples[:index] + self.tuples[index + 1 :])

    def edit(self, index: int, position: int, name: str) -> Workspace:
        t = list(self.tuples[index])
        t[position] = name
        return Workspace(self.graph, (*self.tuples[:index], tuple(t), *self.tuples[index + 1 :]))

    def clear(self) -> Workspace:
        return Workspace(self.graph)

    def search(self, k: int = 20, **options):
        from tuplescout.workloads.intents import search

        if not self.tuples:
            raise ValueError("no example tuple")
        return search(self.graph, [list(t) for t in self.tuples], k, **options)
