"""Other ways to ask: keywords, path templates, patterns, shared neighbours, vectors."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplescout.operators.surroundings import FAR, hops
from tuplescout.plans.evaluate import Evaluator
from tuplescout.plans.intent import IntentEdge, IntentGraph
from tuplescout.session import small, stored
from tuplescout.sources.graph import DataGraph


def keyword_search(graph: DataGraph, vocabulary: DataFrame, words: list[str], d: int = 2) -> DataFrame:
    """(node, total_hops): nodes within d hops of each word, i.e. of the nearest node with that word in its name.

    vocabulary: node, token (see `assist.vocabulary`). However many nodes have a word, they stay a table. Without words
    there are no nodes."""
    words = [w.lower() for w in dict.fromkeys(words)]
    table = graph.spark.createDataFrame(list(enumerate(words)), "q int, token string")
    h = hops(graph, vocabulary.join(F.broadcast(table), "token").select("q", "node"), d, arity=len(words)) if words else graph.names.select("node", F.array(F.lit(FAR)).alias("h")).limit(0)
    words = words or [""]
    total = reduce(lambda a, b: a + b, (F.get("h", F.lit(q)) for q in range(len(words))))
    return graph.named(h.where(F.array_max("h") < FAR).select("node", total.cast("long").alias("total_hops")), "node")


def path_template(graph: DataGraph, steps: list[tuple[str, bool]], start: str) -> DataFrame:
    """(start, end, n_paths): walks along (label, forwards?) steps from a node, counted by their end."""
    at = graph.spark.createDataFrame([(graph.node_id(start), 1)], "end long, n_paths long")
    for prop, forwards in steps:
        a, b = ("subj", "obj") if forwards else ("obj", "subj")
        step = graph.edges(prop).select(F.col(a).alias("end"), F.col(b).alias("to"))
        at = step.join(at, "end").groupBy(F.col("to").alias("end")).agg(F.sum("n_paths").alias("n_paths"))
    return graph.named(at.select(F.lit(start).alias("start"), "end", "n_paths"), "end")


class PatternSpec:
    """A pattern by hand: (variable, label, variable) edges; the answer variables come first."""

    def __init__(self, *answer: str):
        self.names = list(answer)
        self.arity = len(answer)
        self.edges: list[tuple[int, str, int]] = []

    def edge(self, subj: str, prop: str, obj: str) -> PatternSpec:
        for v in (subj, obj):
            if v not in self.names:
                self.names.append(v)
        self.edges.append((self.names.index(subj), prop, self.names.index(obj)))
        return self

    def intent(self, graph: DataGraph) -> IntentGraph:
        kinds = {v: graph.kinds[p][end] for s, p, o in self.edges for end, v in ((0, s), (1, o))}
        return IntentGraph(tuple(self.names), self.arity, tuple(IntentEdge(s, p, o, 1.0) for s, p, o in self.edges), (), tuple(kinds[i] for i in range(len(self.names))))


def match(graph: DataGraph, pattern: PatternSpec, injective: bool = True) -> DataFrame:
    """Distinct bindings of the pattern's answer variables, by name."""
    intent = pattern.intent(graph)
    df = Evaluator(graph, intent, injective=injective, reuse=False).answers(intent.full)
    answer = pattern.names[: pattern.arity]
    df = df.withColumnsRenamed({f"a{i}": n for i, n in enumerate(answer)})
    return graph.named(df, *answer, kinds=dict(zip(answer, intent.kinds)))


def neighbour_jaccard(graph: DataGraph, node: str, props: list[str], k: int = 10) -> DataFrame:
    """(node, jaccard): subjects whose (label, object) sets are most like the node's, itself left out."""
    sets = graph.triples(props).select(F.col("subj").alias("node"), "prop", "obj")
    mine = sets.where(F.col("node") == graph.node_id(node)).select("prop", "obj")
    size = sets.groupBy("node").agg(F.count(F.lit(1)).alias("n"))
    mine, rows = stored(mine, "mine")
    own = F.broadcast(mine.agg(F.count(F.lit(1)).alias("n_own")))  # one row
    shared = sets.join(small(mine, rows, 64), ["prop", "obj"]).groupBy("node").agg(F.count(F.lit(1)).alias("common"))
    scored = shared.join(size, "node").crossJoin(own).where(F.col("node") != graph.node_id(node))
    scored = scored.select("node", (F.col("common") / (F.col("n") + F.col("n_own") - F.col("common"))).alias("jaccard"))
    return graph.named(scored, "node").orderBy(F.desc("jaccard"), "node").limit(k)


def vector_topk(embeddings: DataFrame, vec_id: int, k: int = 10) -> DataFrame:
    """(vec_id, cosine): the nearest vectors to one, itself left out."""
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    one = F.broadcast(embeddings.where(F.col("vec_id") == vec_id).select(F.col("embedding").alias("q")))
    scored = embeddings.where(F.col("vec_id") != vec_id).crossJoin(one).select("vec_id", (dot(F.col("embedding"), F.col("q")) / F.sqrt(dot(F.col("embedding"), F.col("embedding")) * dot(F.col("q"), F.col("q")))).alias("cosine"))
    return scored.orderBy(F.desc("cosine"), "vec_id").limit(k)
