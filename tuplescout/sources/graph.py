"""The data graph: distinct labelled edges, split by label, with the statistics that weights need.

A graph from tables stays a plan: edges of one label read only that label's columns. `stored_graph` keeps a graph as
one table partitioned by label, and bucketed copies by subject and by object for joins without an exchange. Edges with a
null end are no edges. Edges are a set: labels whose subjects may repeat are made distinct.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplescout.functions import ids
from tuplescout.session import shared_path, small
from tuplescout.sources.catalogue import CATALOGUE, Property


class DataGraph:
    """Edges (subj, obj) by label, names of text ids, and kinds of each label's ends."""

    def __init__(self, spark: SparkSession, parts: dict[str, DataFrame], names: DataFrame, kinds: dict[str, tuple[str, str]]):
        self.spark, self.parts, self.names, self.kinds = spark, parts, names, kinds
        self.keyed: frozenset[str] = frozenset()  # labels whose subjects have one object each
        self._counts: dict[str, int] | None = None
        self._ends: dict[str, tuple[int, int]] = {}

    def near(self) -> DataGraph:
        """The graph to explore from a few nodes: itself, or a copy that is laid out for that."""
        return self

    @property
    def props(self) -> list[str]:
        return list(self.parts)

    def edges(self, prop: str) -> DataFrame:
        """The pair table of one label."""
        return self.parts[prop]

    def triples(self, props: list[str] | None = None) -> DataFrame:
        labels = props or self.props
        return reduce(DataFrame.unionByName, (self.parts[p].select("subj", F.lit(p).alias("prop"), "obj") for p in labels))

    def adjacency(self, props: list[str] | None = None, direction: str = "both") -> DataFrame:
        """(node, prop, out, other): each edge seen from its subject (out) and from its object."""
        t = self.triples(props)
        forth = t.select(F.col("subj").alias("node"), "prop", F.lit(True).alias("out"), F.col("obj").alias("other"))
        back = t.select(F.col("obj").alias("node"), "prop", F.lit(False).alias("out"), F.col("subj").alias("other"))
        return {"both": forth.unionByName(back), "out": forth, "in": back}[direction]

    def adjacent(self, nodes: DataFrame, rows: int, labels: list[str] | None = None, direction: str = "both") -> DataFrame:
        """Adjacency rows joined with a frame that has a column `node`, of about so many rows."""
        return self.adjacency(labels, direction).join(small(nodes, rows), "node")

    # statistics ---------------------------------------------------------------------------------------------------
    def prop_stats(self) -> DataFrame:
        """prop, n_edges, n_subj, n_obj, rarity = ln(all edges / edges of the label)."""
        per = self.triples().groupBy("prop").agg(F.count(F.lit(1)).alias("n_edges"), F.count_distinct("subj").alias("n_subj"), F.count_distinct("obj").alias("n_obj"))
        total = per.agg(F.sum("n_edges").alias("total"))
        return per.crossJoin(F.broadcast(total)).select("prop", "n_edges", "n_subj", "n_obj", F.log(F.col("total") / F.col("n_edges")).alias("rarity"))

    def counts(self) -> dict[str, int]:
        """Edges of each label; one row a label, kept once counted."""
        if self._counts is None:
            self._counts = dict(self.triples().groupBy("prop").count().collect())
        return self._counts

    def ends(self, props: list[str]) -> dict[str, tuple[int, int]]:
        """About how many subjects and objects each of a few labels has, kept once counted; for estimates only."""
        if missing := sorted(set(props) - set(self._ends)):
            self._ends |= dict.fromkeys(missing, (0, 0))
            for p, s, o in self.triples(missing).groupBy("prop").agg(F.approx_count_distinct("subj"), F.approx_count_distinct("obj")).collect():  # one row a label
                self._ends[p] = (s, o)
        return self._ends

    def out_counts(self, keys: DataFrame | None = None, labels: list[str] | None = None) -> DataFrame:
        """(prop, subj, n): edges with that label and subject; only of the given (prop, subj) keys if there are any.

        labels: those that the keys have, so that others are not read."""
        t = self.triples(labels)
        return (t.join(keys, ["prop", "subj"], "left_semi") if keys is not None else t).groupBy("prop", "subj").agg(F.count(F.lit(1)).alias("n"))

    def in_counts(self, keys: DataFrame | None = None, labels: list[str] | None = None) -> DataFrame:
        t = self.triples(labels)
        return (t.join(keys, ["prop", "obj"], "left_semi") if keys is not None else t).groupBy("prop", "obj").agg(F.count(F.lit(1)).alias("n"))

    def degrees(self) -> DataFrame:
        """(node, n_in, n_out)."""
        return self.adjacency().groupBy("node").agg(F.count_if(~F.col("out")).alias("n_in"), F.count_if(F.col("out")).alias("n_out"))

    # names --------------------------------------------------------------------------------------------------------
    def named(self, df: DataFrame, *columns: str, kinds: dict[str, str] | None = None) -> DataFrame:
        """Replaces id columns by names. A column that is known to hold a kind with numeric keys needs no join."""
        for c in columns:
            if (kinds or {}).get(c) in ids.NUMERIC:
                df = df.withColumn(c, ids.name_of(F.col(c), F.lit(None).cast("string")))
                continue
            d = self.names.select(F.col("node").alias("__n"), F.col("name").alias("__t"))
            df = df.join(d, (F.col(c) == F.col("__n")) & (ids.code_of(F.col(c)) > len(ids.NUMERIC)), "left")
            df = df.withColumn(c, ids.name_of(F.col(c), F.col("__t"))).drop("__n", "__t")
        return df

    def node_id(self, name: str) -> int:
        """The id behind kind:key."""
        kind, _, key = name.partition(":")
        if kind in ids.NUMERIC:
            return (ids.CODES[kind] << ids.SHIFT) + int(key)
        kind, key = (kind, key) if kind in ids.CODES else ("node", name)
        return self.spark.range(1).select(ids.packed(kind, F.lit(key))).first()[0]

    def name_collisions(self) -> DataFrame:
        """Ids that two names share; must be empty."""
        return self.names.groupBy("node").agg(F.count_distinct("name").alias("n")).where("n > 1")

    def known(self, nodes: list[int]) -> set[int]:
        """Those of a few nodes that have an edge."""
        t = self.triples()
        ends = t.where(F.col("subj").isin(nodes)).select(F.col("subj").alias("n")).unionByName(t.where(F.col("obj").isin(nodes)).select(F.col("obj").alias("n")))
        return {r[0] for r in ends.distinct().collect()}  # at most the given ones

    # other graphs -------------------------------------------------------------------------------------------------
    @classmethod
    def from_tables(cls, spark: SparkSession, sf_dir: str, catalogue: tuple[Property, ...] = CATALOGUE, trust_keys: bool = True) -> DataGraph:
        """trust_keys: subjects of keyed labels are primary keys, so those pairs need no shuffle to be distinct."""
        parts, names = {}, []
        for p in catalogue:
            rows = spark.read.parquet(f"{sf_dir}/{p.table}.parquet").where(p.where).select(F.expr(p.subj).alias("s"), F.expr(p.obj).alias("o")).where("s is not null and o is not null")
            pairs = rows.select(ids.packed(p.subj_kind, F.col("s")).alias("subj"), ids.packed(p.obj_kind, F.col("o")).alias("obj"))
            parts[p.name] = pairs if p.keyed and trust_keys else pairs.distinct()
            if p.obj_kind in ids.TEXT:
                names.append(rows.select(ids.packed(p.obj_kind, F.col("o")).alias("node"), F.concat(F.lit(p.obj_kind + ":"), F.col("o").cast("string")).alias("name")).distinct())
        kinds = {p.name: (p.subj_kind, p.obj_kind) for p in catalogue}
        out = cls(spark, parts, reduce(DataFrame.unionByName, names).distinct(), kinds)
        out.keyed = frozenset(p.name for p in catalogue if p.keyed and trust_keys)
        return out

    @classmethod
    def from_triples(cls, triples: DataFrame) -> DataGraph:
        """Any three text columns subj, prop, obj; all nodes are of the kind `node`. Labels are collected: a vocabulary."""
        t = triples.select(*[F.col(c).cast("string").alias(c) for c in ("subj", "prop", "obj")]).dropna().distinct()
        pair = t.select("prop", ids.packed("node", F.col("subj")).alias("subj"), ids.packed("node", F.col("obj")).alias("obj"))
        names = t.select(F.explode(F.array("subj", "obj")).alias("name")).distinct().select(ids.packed("node", F.col("name")).alias("node"), "name")
        labels = sorted(r[0] for r in t.select("prop").distinct().collect())
        audited(names)
        return cls(triples.sparkSession, {p: pair.where(F.col("prop") == p).select("subj", "obj") for p in labels}, names, {p: ("node", "node") for p in labels})


class CollidingNames(ValueError):
    """Two names have one id."""


def audited(names: DataFrame) -> None:
    """Raises if two names of a (node, name) table share an id."""
    clash = names.groupBy("node").agg(F.min("name").alias("a"), F.max("name").alias("b")).where("a <> b").first()
    if clash is not None:
        raise CollidingNames(f"{clash['a']} and {clash['b']} have the id {clash['node']}")


def write_vertical(graph: DataGraph, name: str, buckets: int = 8) -> None:
    """Two catalog tables, name_by_subj and name_by_obj: partitioned by label, bucketed and sorted by one end."""
    for end in ("subj", "obj"):
        graph.triples().write.mode("overwrite").format("parquet").partitionBy("prop").bucketBy(buckets, end).sortBy(end).saveAsTable(f"{name}_by_{end}")


def read_property(spark: SparkSession, name: str, prop: str, by: str = "subj") -> DataFrame:
    """One label's pairs from the layout that is bucketed by that end."""
    return spark.table(f"{name}_by_{by}").where(F.col("prop") == prop).select("subj", "obj")


def stored_graph(graph: DataGraph, path: str) -> DataGraph:
    """The same graph, read from Parquet that is partitioned by label (one write, then only touched labels are read).

    The rebalance hint splits large labels over several files and keeps small ones in one."""
    graph.triples().hint("rebalance", "prop").write.mode("overwrite").partitionBy("prop").parquet(f"{path}/triples")
    graph.names.write.mode("overwrite").parquet(f"{path}/names")
    out = open_graph(graph.spark, path, graph.kinds)
    out.keyed = graph.keyed
    audited(out.names)
    return out


class StoredGraph(DataGraph):
    """A graph in one table that is partitioned by label."""

    def __init__(self, spark: SparkSession, table: DataFrame, names: DataFrame, kinds: dict[str, tuple[str, str]]):
        self.table = table
        self.near_path: str | None = None
        self._near: DataGraph | None = None
        super().__init__(spark, {p: table.where(F.col("prop") == p).select("subj", "obj") for p in kinds}, names, kinds)

    def triples(self, props: list[str] | None = None) -> DataFrame:
        return (self.table.where(F.col("prop").isin(props)) if props else self.table).select("subj", "prop", "obj")

    def near(self) -> DataGraph:
        """With a near_path: the same graph with its adjacency in node buckets, written there when it is first needed."""
        if self.near_path is None:
            return self
        if self._near is None:
            rows = 2 * sum(self.counts().values())
            self._near = with_adjacency(self, self.near_path, max(16, rows // BUCKET_ROWS))
        return self._near


class AdjacencyGraph(StoredGraph):
    """A stored graph with its adjacency in node buckets: a small frontier reads only the buckets of its nodes.

    Each row has its edge's participation as well, so that weights need no counting."""

    #: Frontiers up to so many nodes come to the driver to name their buckets.
    NAMED_NODES = 1000

    def __init__(self, spark: SparkSession, table: DataFrame, names: DataFrame, kinds: dict[str, tuple[str, str]], buckets: DataFrame, n: int):
        super().__init__(spark, table, names, kinds)
        self.buckets, self.n = buckets, n

    def adjacency(self, props: list[str] | None = None, direction: str = "both") -> DataFrame:
        rows = self.buckets.where(F.col("prop").isin(props)) if props else self.buckets
        rows = rows if direction == "both" else rows.where(F.col("out") == (direction == "out"))
        return rows.select("node", "prop", "out", "other", "participation")

    def adjacent(self, nodes: DataFrame, rows: int, labels: list[str] | None = None, direction: str = "both") -> DataFrame:
        near = self.buckets
        if rows <= self.NAMED_NODES:
            wanted = [r[0] for r in nodes.select(_bucket("node", self.n).alias("b")).distinct().collect()]  # at most NAMED_NODES
            near = near.where(F.col("node_bucket").isin(wanted))
        kept = AdjacencyGraph(self.spark, self.table, self.names, self.kinds, near, self.n)
        return kept.adjacency(labels, direction).join(small(nodes, rows), "node")


#: Adjacency rows of a node bucket, about; and tasks that write one bucket, so that a hub's rows are not one task's.
BUCKET_ROWS, BUCKET_TASKS = 250_000, 8


def _bucket(node: str, n: int):
    return F.pmod(F.xxhash64(node), F.lit(n)).cast("int")


def with_adjacency(graph: StoredGraph, path: str, n: int = 64) -> AdjacencyGraph:
    """Writes the adjacency once, partitioned by node bucket and sorted by node within."""
    t = graph.triples()
    t = t.join(graph.out_counts().withColumnRenamed("n", "n_out"), ["prop", "subj"]).join(graph.in_counts().withColumnRenamed("n", "n_in"), ["prop", "obj"])
    seen = lambda out, node, other: F.struct(F.col(node).alias("node"), "prop", F.lit(out).alias("out"), F.col(other).alias("other"), (F.col("n_out") + F.col("n_in") - 1).alias("participation"))
    rows = t.select(F.inline(F.array(seen(True, "subj", "obj"), seen(False, "obj", "subj")))).withColumn("node_bucket", _bucket("node", n))
    dealt = rows.repartition("node_bucket", F.pmod(F.xxhash64("other"), F.lit(BUCKET_TASKS))).sortWithinPartitions("node_bucket", "node")
    dealt.write.mode("overwrite").partitionBy("node_bucket").parquet(f"{path}/adjacency")
    read = graph.spark.read.schema("node long, prop string, out boolean, other long, participation long, node_bucket int").parquet(f"{path}/adjacency")
    return AdjacencyGraph(graph.spark, graph.table, graph.names, graph.kinds, read, n)


def open_graph(spark: SparkSession, path: str, kinds: dict[str, tuple[str, str]]) -> StoredGraph:
    table = spark.read.schema("subj long, obj long, prop string").parquet(f"{path}/triples")
    return StoredGraph(spark, table, spark.read.schema("node long, name string").parquet(f"{path}/names"), kinds)


_opened: dict[tuple[str, str], StoredGraph] = {}


def graph_of(spark: SparkSession, sf_dir: str) -> StoredGraph:
    """The tables' graph, stored once a session in the shared folder."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _opened:
        _opened[key] = stored_graph(DataGraph.from_tables(spark, sf_dir), shared_path(spark, "graph"))
        _opened[key].near_path = shared_path(spark, "near")
    return _opened[key]
