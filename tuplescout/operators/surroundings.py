"""What lies around example entities, without bystanders, weighted."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplescout.session import small, stored
from tuplescout.sources.graph import DataGraph

FAR = 1 << 20  # hops of a node that an entity does not reach


class NoEdges(ValueError):
    """Nothing lies around the example entities."""


class DisconnectedExample(ValueError):
    """The example entities don't hang together within the hop limit."""


def _explored(graph: DataGraph, entities: list[int] | DataFrame, d: int, *, arity: int | None = None, direction: str = "both", hub_cap: int | None = None, labels: list[str] | None = None, fused: bool = False) -> tuple[DataFrame, DataFrame]:
    """(hops, edges read on the way). Each step joins the frontier with the adjacency once and is written; nothing else
    reads the graph."""
    if d < 1:
        raise ValueError("d must be at least 1")
    graph, spark = graph.near(), graph.spark
    if isinstance(entities, DataFrame):
        seen, rows = stored(entities.select(F.col("q").cast("int").alias("q"), "node", F.lit(0).alias("hops")).distinct(), "start")
    else:
        seen, rows, arity = spark.createDataFrame([(q, n, 0) for q, n in enumerate(entities)], "q int, node long, hops int"), len(entities), len(entities)
    frontier = seen.select("q", "node", *([F.array().cast("array<struct<prop:string,out:boolean>>").alias("by")] if fused else []))
    edges = []
    for k in range(1, d + 1):
        if hub_cap is not None:
            degree = graph.adjacent(frontier.select("node").distinct(), rows, labels, direction).groupBy("node").count()
            frontier = frontier.join(degree.where(F.col("count") <= hub_cap).select("node"), "node", "left_semi")
        step = graph.adjacent(frontier, rows, labels, direction)
        if fused:
            step = step.where(~F.array_contains("by", F.struct("prop", "out"))).drop("by")
        step, _ = stored(step, "step")
        subj, obj = F.when(F.col("out"), F.col("node")).otherwise(F.col("other")), F.when(F.col("out"), F.col("other")).otherwise(F.col("node"))
        edges.append(step.select(subj.alias("subj"), "prop", obj.alias("obj"), *[c for c in step.columns if c == "participation"]))
        found = step.groupBy("q", F.col("other").alias("node")).agg(*([F.collect_set(F.struct("prop", (~F.col("out")).alias("out"))).alias("by")] if fused else []), F.lit(k).alias("hops"))
        frontier, rows = stored(found.join(seen.select("q", "node"), ["q", "node"], "left_anti"), "frontier")
        seen = seen.unionByName(frontier.select("q", "node", "hops"))
        frontier = frontier.drop("hops")
        if not rows:
            break
    each = [F.coalesce(F.min(F.when(F.col("q") == q, F.col("hops"))), F.lit(FAR)) for q in range(arity)]
    return stored(seen.groupBy("node").agg(F.array(*each).alias("h")), "hops")[0], reduce(DataFrame.unionByName, edges).distinct()


def hops(graph: DataGraph, entities: list[int] | DataFrame, d: int, **options) -> DataFrame:
    """(node, h): for each node within d hops of an entity the hops from each of them, an array in their order.

    Entities may be a table (q, node) instead, with arity: of the nodes of one q any counts. hub_cap: nodes with more edges are reached but not left.
    fused: a node is not left by a label and orientation through which it was reached, so the crowd at a hub is never
    read."""
    return _explored(graph, entities, d, **options)[0]


def around(graph: DataGraph, entities: list[int], d: int, **options) -> tuple[DataFrame, DataFrame]:
    """(hops, edges): edges on undirected paths of length up to d from an entity; one end is within d - 1 hops."""
    h, edges = _explored(graph, entities, d, **options)
    return h, stored(edges, "surroundings")[0]


def _with_hops(edges: DataFrame, h: DataFrame, arity: int) -> DataFrame:
    far = F.array(*[F.lit(FAR)] * arity)
    for end, name in (("subj", "hs"), ("obj", "ho")):
        edges = edges.join(h.select(F.col("node").alias(end), F.col("h").alias(name)), end, "left").withColumn(name, F.coalesce(name, far))
    return edges


def _inward(from_: str, to: str, d: int, arity: int) -> Column:
    """An edge is inward at an end if some entity is as near to its other end, within d - 1 hops."""
    return reduce(Column.__or__, [(F.get(from_, F.lit(q)) <= d - 1) & (F.get(from_, F.lit(q)) <= F.get(to, F.lit(q))) for q in range(arity)])


def flagged(edges: DataFrame, h: DataFrame, arity: int, d: int) -> DataFrame:
    """Edges with hops of both ends and `bystander`: at one end it is not inward, but another edge of its label and
    orientation there is."""
    e = _with_hops(edges, h, arity).withColumns({"in_subj": _inward("ho", "hs", d, arity), "in_obj": _inward("hs", "ho", d, arity)})
    for end in ("subj", "obj"):
        crowd = e.where(F.col(f"in_{end}")).select(end, "prop").distinct().withColumn(f"led_{end}", F.lit(True))
        e = e.join(crowd, [end, "prop"], "left")
    beside = lambda end: ~F.col(f"in_{end}") & F.coalesce(F.col(f"led_{end}"), F.lit(False))
    return e.withColumn("bystander", beside("subj") | beside("obj")).drop("led_subj", "led_obj", "in_subj", "in_obj")


def drop_bystanders(edges: DataFrame, h: DataFrame, arity: int, d: int) -> DataFrame:
    return flagged(edges, h, arity, d).where(~F.col("bystander")).select(*edges.columns)


def keep_connected(edges: DataFrame, entities: list[int], d: int) -> DataFrame:
    """Edges whose one end is still within d - 1 hops of an entity over the edges that are left."""
    spark = edges.sparkSession
    reached = spark.createDataFrame([(n,) for n in entities], "node long")
    both = edges.select(F.col("subj").alias("node"), F.col("obj").alias("other")).unionByName(edges.select(F.col("obj").alias("node"), F.col("subj").alias("other")))
    for _ in range(d - 1):
        reached = reached.unionByName(both.join(reached, "node", "left_semi").select(F.col("other").alias("node"))).distinct()
    reached, rows = stored(reached, "reached")
    left = edges.join(small(reached.withColumnRenamed("node", "subj"), rows), "subj", "left_semi")
    right = edges.join(small(reached.withColumnRenamed("node", "obj"), rows), "obj", "left_semi")
    return left.unionByName(right.select(*left.columns)).distinct()


FACTORS = ("rarity", "participation", "depth")


def weigh(graph: DataGraph, edges: DataFrame, h: DataFrame, arity: int, factors: tuple[str, ...] = FACTORS, role: str = "same", rarity: str = "log", labels: list[str] | None = None) -> DataFrame:
    """subj, prop, obj, rarity, participation, depth, weight = rarity / (participation * depth ** 2).

    Participation counts edges of the label with the same subject or the same object, the edge itself once; with
    role "any", with either end at either place; edges that have a participation column keep it. labels: those that the
    edges have, if they are few. Depth is 1 for edges at an entity. Factors left out count as 1."""
    counts = graph.counts()
    total = sum(counts.values())
    table = graph.spark.createDataFrame([(p, float(total / n)) for p, n in counts.items() if n], "prop string, ratio double")
    e = _with_hops(edges, h, arity).withColumn("depth", 1 + F.least(F.array_min("hs"), F.array_min("ho"))).drop("hs", "ho")
    e = e.join(F.broadcast(table), "prop").withColumn("rarity", F.log("ratio") if rarity == "log" else F.col("ratio"))
    if "participation" not in e.columns:
        outs = graph.out_counts(e.select("prop", "subj").distinct(), labels)
        ins = graph.in_counts(e.select("prop", "obj").distinct(), labels)
        e = e.join(outs.withColumnRenamed("n", "n_out"), ["prop", "subj"]).join(ins.withColumnRenamed("n", "n_in"), ["prop", "obj"])
        e = e.withColumn("participation", F.col("n_out") + F.col("n_in") - 1)
    if role == "any":
        back = graph.in_counts(e.select("prop", F.col("subj").alias("obj")).distinct()).select("prop", F.col("obj").alias("subj"), F.col("n").alias("n_back"))
        forth = graph.out_counts(e.select("prop", F.col("obj").alias("subj")).distinct()).select("prop", F.col("subj").alias("obj"), F.col("n").alias("n_forth"))
        e = e.join(back, ["prop", "subj"], "left").join(forth, ["prop", "obj"], "left")
        e = e.withColumn("participation", F.col("participation") + F.coalesce("n_back", F.lit(0)) + F.coalesce("n_forth", F.lit(0)))
    weight = (F.col("rarity") if "rarity" in factors else F.lit(1.0)) / (
        (F.col("participation") if "participation" in factors else F.lit(1)) * (F.col("depth") * F.col("depth") if "depth" in factors else F.lit(1)))
    return e.select("subj", "prop", "obj", "rarity", F.col("participation").cast("long"), F.col("depth").cast("int"), weight.alias("weight"))


def discover(graph: DataGraph, entities: list[int], d: int = 2, reduce_: str = "exact", **options) -> DataFrame:
    """Weighted edges around the entities, bystanders gone (`exact`), never read (`fused`) or kept (`none`)."""
    if reduce_ not in ("exact", "fused", "none"):
        raise ValueError(reduce_)
    h, edges = around(graph, entities, d, fused=reduce_ == "fused", **options)
    if reduce_ != "none":
        edges = keep_connected(drop_bystanders(edges, h, len(entities), d), entities, d)
    return weigh(graph, edges, h, len(entities))
