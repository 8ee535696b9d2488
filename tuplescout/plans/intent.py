"""The intent graph: a small weighted connected graph around the example entities, chosen greedily on the driver."""

from __future__ import annotations

import heapq
import itertools
import json
import math
from collections import defaultdict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tuplescout.operators.surroundings import DisconnectedExample, NoEdges
from tuplescout.session import stored

MOST_EDGES = 62  # bits of a mask
#: At most so many edges come to the driver as they are.
COLLECTED = 50_000


@dataclass(frozen=True)
class IntentEdge:
    """subj and obj are positions in the intent's nodes."""

    subj: int
    prop: str
    obj: int
    weight: float


@dataclass(frozen=True)
class IntentGraph:
    """nodes: names of the concrete nodes behind the variables; the first `arity` are the example's entities."""

    nodes: tuple[str, ...]
    arity: int
    edges: tuple[IntentEdge, ...]
    examples: tuple[tuple[str, ...], ...] = ()
    kinds: tuple[str, ...] = field(default=())

    @property
    def full(self) -> int:
        return (1 << len(self.edges)) - 1

    def score(self, mask: int) -> float:
        """Sum of weights in ascending order of edges, so that equal sets give equal sums."""
        return sum(e.weight for i, e in enumerate(self.edges) if mask >> i & 1)

    def kind(self, var: int) -> str:
        return self.kinds[var] if self.kinds else self.nodes[var].partition(":")[0]

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(i, self.nodes[e.subj], e.prop, self.nodes[e.obj], e.weight) for i, e in enumerate(self.edges)]
        return spark.createDataFrame(rows, "eid int, subj string, prop string, obj string, weight double")

    def to_dot(self) -> str:
        lines = [f'  n{i} [label={json.dumps(n)}{", shape=box" if i < self.arity else ""}];' for i, n in enumerate(self.nodes)]
        lines += [f'  n{e.subj} -> n{e.obj} [label={json.dumps(f"{e.prop} {e.weight:.4f}")}];' for e in self.edges]
        return "digraph intent {\n" + "\n".join(lines) + "\n}\n"

    def to_json(self) -> str:
        return json.dumps({"nodes": self.nodes, "arity": self.arity, "edges": [[e.subj, e.prop, e.obj, e.weight] for e in self.edges]})


Edge = tuple[str, str, str, float]  # subj, prop, obj, weight


def _heaviest_at(weighted: DataFrame, nodes: list[str], per: int) -> DataFrame:
    """The `per` heaviest edges of each label and orientation at each of a few nodes."""
    parts = []
    for end, other in (("subj", "obj"), ("obj", "subj")):
        rank = F.row_number().over(Window.partitionBy(end, "prop").orderBy(F.desc("weight"), other))
        parts.append(weighted.where(F.col(end).isin(nodes)).withColumn("r", rank).where(F.col("r") <= per).drop("r"))
    return parts[0].unionByName(parts[1]).distinct()


def connecting(weighted: DataFrame, entities: list[str], d: int) -> list[Edge]:
    """The edges of the paths that join the entities one by one: of the fewest hops, then the heaviest (cost 1 / weight),
    then by names; at most 2 d hops each. Frontiers stay tables; each node keeps its best path only."""
    spark, joined, out = weighted.sparkSession, {entities[0]}, []
    edge = F.struct("subj", "prop", "obj", "weight")
    both = weighted.select(F.col("subj").alias("at"), F.col("obj").alias("to"), edge.alias("e")).unionByName(weighted.select(F.col("obj").alias("at"), F.col("subj").alias("to"), edge.alias("e")))
    for x in dict.fromkeys(entities[1:]):
        if x in joined:
            continue
        path = "array<struct<subj:string,prop:string,obj:string,weight:double>>"
        frontier = spark.createDataFrame([(n,) for n in sorted(joined)], "at string").select("at", F.lit(0.0).alias("cost"), F.array().cast(path).alias("path"))
        seen, found = frontier.select("at"), None
        for _ in range(2 * d):
            step = both.join(frontier, "at").select(F.col("to").alias("at"), (F.col("cost") + 1 / F.greatest(F.col("e.weight"), F.lit(1e-12))).alias("cost"), F.concat("path", F.array("e")).alias("path"))
            best = step.join(seen, "at", "left_anti").groupBy("at").agg(F.min(F.struct("cost", "path")).alias("b")).select("at", "b.cost", "b.path")
            frontier, rows = stored(best, "paths")
            found = frontier.where(F.col("at") == x).first()
            if found is not None or not rows:
                break
            seen = seen.unionByName(frontier.select("at"))
        if found is None:
            raise DisconnectedExample(f"{x} is not connected with {sorted(joined)} in the surroundings")
        edges = [tuple(e) for e in found["path"]]
        out += [e for e in edges if e not in out]
        joined |= {n for e in edges for n in (e[0], e[2])}
    return out


def intent_of(weighted: DataFrame, entities: list[str], m: int = 10, strategy: str = "grow", max_twins: int | None = 1, d: int = 2, most: int = COLLECTED) -> IntentGraph:
    """The intent from a table of weighted edges by names.

    Up to `most` edges come to the driver as they are. Above that only those that the greedy choice can take do: the
    connecting paths, and, until no node is added, for the nodes chosen so far the m heaviest edges of each label and
    orientation (a new leaf is among them, since at most m - 1 others were taken before it) and all edges between them.
    So `grow` gives the same intent either way; the other strategies then choose among these edges."""
    weighted, rows = stored(weighted, "weighted")
    if rows <= most:
        return intent_graph([tuple(r) for r in weighted.select("subj", "prop", "obj", "weight").collect()], entities, m, strategy, max_twins, d)
    weighted = weighted.select("subj", "prop", "obj", "weight")
    paths = connecting(weighted, entities, d)
    edges = {e[:3]: e for e in paths}
    reached = {*entities, *(n for e in paths for n in (e[0], e[2]))}
    while True:
        edges |= {tuple(r)[:3]: tuple(r) for r in _heaviest_at(weighted, sorted(reached), m).collect()}
        inside = weighted.where(F.col("subj").isin(sorted(reached)) & F.col("obj").isin(sorted(reached)))
        edges |= {tuple(r)[:3]: tuple(r) for r in inside.collect()}
        out = intent_graph(list(edges.values()), entities, m, strategy, max_twins, d)
        if set(out.nodes) <= reached:
            return out
        reached |= set(out.nodes)


def intent_graph(edges: list[Edge], entities: list[str], m: int = 10, strategy: str = "grow", max_twins: int | None = 1, d: int = 2) -> IntentGraph:
    """edges: the weighted surroundings by names. Strategies: grow, sweep, split, exact."""
    if not 1 <= m <= MOST_EDGES:
        raise ValueError(f"m must be between 1 and {MOST_EDGES}")
    if not edges:
        raise NoEdges(f"no edge lies around {entities}")
    edges = sorted({(s, p, o): (s, p, o, w) for s, p, o, w in edges}.values(), key=lambda e: (-e[3], e[:3]))
    chosen = {"grow": _grow, "sweep": _sweep, "split": _split, "exact": _exact}[strategy](edges, list(entities), m, max_twins, d)
    return as_intent(chosen, entities)


def as_intent(edges: list[Edge], entities: list[str]) -> IntentGraph:
    if len(set(entities)) < len(entities):
        raise ValueError(f"an entity occurs twice in {entities}")
    nodes = list(entities)
    arity = len(nodes)
    edges = sorted(edges, key=lambda e: (-e[3], e[:3]))
    for s, _, o, _ in edges:
        nodes += [n for n in (s, o) if n not in nodes]
    at = {n: i for i, n in enumerate(nodes)}
    return IntentGraph(tuple(nodes), arity, tuple(IntentEdge(at[s], p, at[o], w) for s, p, o, w in edges), (tuple(entities),))


class _Union:
    def __init__(self):
        self.up: dict[str, str] = {}

    def find(self, x: str) -> str:
        self.up.setdefault(x, x)
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, a: str, b: str) -> None:
        self.up[self.find(a)] = self.find(b)


def connects(edges: list[Edge], entities: list[str]) -> bool:
    """Connected, and with all entities."""
    if not edges:
        return False
    u = _Union()
    for s, _, o, _ in edges:
        u.join(s, o)
    return len({u.find(x) for x in [*entities, *(n for s, _, o, _ in edges for n in (s, o))]}) == 1 and all(any(x in (s, o) for s, _, o, _ in edges) for x in entities)


def _incident(edges: list[Edge]) -> dict[str, list[Edge]]:
    out: dict[str, list[Edge]] = defaultdict(list)
    for e in edges:
        out[e[0]].append(e)
        if e[2] != e[0]:
            out[e[2]].append(e)
    return out


def _shortest(edges: list[Edge], source: set[str], target: set[str], penalty: float = 1e-6) -> list[Edge]:
    """A path of the fewest hops; among those the heavier edges (cost 1 / weight), then names."""
    incident = _incident(edges)
    heap = [((0, 0.0), n, []) for n in sorted(source)]
    heapq.heapify(heap)
    done: set[str] = set()
    while heap:
        cost, node, path = heapq.heappop(heap)
        if node in target:
            return path
        if node in done:
            continue
        done.add(node)
        for e in incident[node]:
            other = e[2] if e[0] == node else e[0]
            if other not in done:
                heapq.heappush(heap, ((cost[0] + 1, cost[1] + 1 / max(e[3], 1e-12)), other, [*path, e]))
    return []


def _base(edges: list[Edge], entities: list[str]) -> list[Edge]:
    """Union of shortest paths that joins the entities one by one."""
    joined, out = {entities[0]}, []
    for x in dict.fromkeys(entities[1:]):
        if x in joined:
            continue
        path = _shortest(edges, joined, {x})
        if not path:
            raise DisconnectedExample(f"{x} is not connected with {sorted(joined)} in the surroundings")
        out += [e for e in path if e not in out]
        joined |= {n for e in path for n in (e[0], e[2])}
    return out


def _twin(e: Edge, node: str, chosen: list[Edge], max_twins: int | None) -> bool:
    """Whether e would hang a new leaf on a node that has enough edges of that label and orientation."""
    if max_twins is None:
        return False
    side = 0 if e[0] == node else 2
    return sum(1 for c in chosen if c[1] == e[1] and c[side] == node) >= max_twins


def _append(edges: list[Edge], chosen: list[Edge], nodes: set[str], m: int, max_twins: int | None) -> list[Edge]:
    """Adds the heaviest edge at a chosen node until m."""
    incident = _incident(edges)
    heap: list[tuple] = []
    pushed: set[tuple] = set()

    def push(node: str) -> None:
        for e in incident[node]:
            if e[:3] not in pushed:
                pushed.add(e[:3])
                heapq.heappush(heap, (-e[3], e[:3], e))

    for n in sorted(nodes):
        push(n)
    have = {e[:3] for e in chosen}
    while heap and len(chosen) < m:
        e = heapq.heappop(heap)[2]
        if e[:3] in have:
            continue
        fresh = [n for n in (e[0], e[2]) if n not in nodes]
        if fresh and _twin(e, e[2] if e[0] in fresh else e[0], chosen, max_twins):
            continue
        chosen.append(e)
        have.add(e[:3])
        for n in fresh:
            nodes.add(n)
            push(n)
    return chosen


def _grow(edges: list[Edge], entities: list[str], m: int, max_twins: int | None, d: int) -> list[Edge]:
    chosen = _base(edges, entities)
    return _append(edges, chosen, {*entities, *(n for e in chosen for n in (e[0], e[2]))}, max(m, len(chosen)), max_twins)


def _sweep(edges: list[Edge], entities: list[str], m: int, max_twins: int | None, d: int) -> list[Edge]:
    """The shortest head of edges by weight whose component holds the entities, peeled down to m."""
    u, head = _Union(), []
    for e in edges:
        head.append(e)
        u.join(e[0], e[2])
        if len({u.find(x) for x in entities}) == 1 and any(entities[0] in (a[0], a[2]) for a in head):
            break
    else:
        raise DisconnectedExample(f"{entities} are not connected in the surroundings")
    if len(head) > 2000:
        return _grow(edges, entities, m, max_twins, d)
    top = u.find(entities[0])
    chosen = [e for e in head if u.find(e[0]) == top]
    while len(chosen) > m:
        for e in sorted(chosen, key=lambda e: (e[3], e[:3])):
            rest = [x for x in chosen if x is not e]
            if connects(rest, entities):
                chosen = rest
                break
        else:
            break
    return _append(edges, chosen, {*entities, *(n for e in chosen for n in (e[0], e[2]))}, m, max_twins)


def _paths(edges: list[Edge], a: str, b: str, d: int) -> list[list[Edge]]:
    """Simple paths of at most d hops, heaviest first, one for each sequence of labels and directions."""
    incident, found = _incident(edges), []

    def walk(node: str, path: list[Edge], seen: set[str]) -> None:
        if node == b:
            found.append(path)
            return
        if len(path) < d:
            for e in incident[node]:
                other = e[2] if e[0] == node else e[0]
                if other not in seen:
                    walk(other, [*path, e], seen | {other})

    walk(a, [], {a})
    found.sort(key=lambda p: (-sum(e[3] for e in p), [e[:3] for e in p]))
    kept: dict[tuple, list[Edge]] = {}
    for p in found:
        node, signature = a, []
        for e in p:
            signature.append((e[1], e[0] == node))
            node = e[2] if e[0] == node else e[0]
        kept.setdefault(tuple(signature), p)
    return list(kept.values())


def _split(edges: list[Edge], entities: list[str], m: int, max_twins: int | None, d: int) -> list[Edge]:
    """A connecting part of ceil(m / (arity + 1)) edges from several paths, the rest grown around each entity."""
    budget, chosen = math.ceil(m / (len(set(entities)) + 1)), _base(edges, entities)
    for a, b in itertools.combinations(dict.fromkeys(entities), 2):
        for path in _paths(edges, a, b, d):
            new = [e for e in path if e not in chosen]
            if len(chosen) + len(new) <= budget:
                chosen += new
    share = max(1, (m - len(chosen)) // max(1, len(set(entities))))
    for x in dict.fromkeys(entities):
        chosen = _append([e for e in edges if x in (e[0], e[2])], chosen, {*entities, *(n for e in chosen for n in (e[0], e[2]))}, min(m, len(chosen) + share), max_twins)
    return _append(edges, chosen, {*entities, *(n for e in chosen for n in (e[0], e[2]))}, max(m, len(chosen)), max_twins)


def _exact(edges: list[Edge], entities: list[str], m: int, max_twins: int | None, d: int) -> list[Edge]:
    """The heaviest connected graph of m edges with all entities, by trying all; for small inputs."""
    if len(edges) > 24:
        raise ValueError("exact search is for at most 24 edges")
    for size in range(min(m, len(edges)), 0, -1):
        fits = [list(c) for c in itertools.combinations(edges, size) if connects(list(c), entities)]
        if fits:
            return max(fits, key=lambda c: (sum(e[3] for e in c), [e[:3] for e in c]))
    raise DisconnectedExample(f"{entities} are not connected in the surroundings")


def merge_intents(intents: list[IntentGraph], m: int, how: str = "union") -> IntentGraph:
    """One intent from several example tuples of one arity.

    Entities become position variables. Other nodes align by signature: how they hang (label, direction) on nodes that
    are aligned already, heaviest edges first. Equal edges unite; weight = occurrences * largest weight."""
    if len({g.arity for g in intents}) != 1:
        raise ValueError("example tuples of one search need one arity")
    arity, united, names = intents[0].arity, {}, {}
    for g in intents:
        label: dict[int, str] = {i: f"?{i}" for i in range(arity)}
        used: dict[tuple, int] = defaultdict(int)
        waiting = sorted(g.edges, key=lambda e: (-e.weight, e.prop, g.nodes[e.subj], g.nodes[e.obj]))
        while waiting:
            e = next((e for e in waiting if e.subj in label or e.obj in label), None)
            if e is None:
                break
            waiting.remove(e)
            for here, there, way in ((e.subj, e.obj, ">"), (e.obj, e.subj, "<")):
                if here in label and there not in label:
                    sign = (label[here], way, e.prop)
                    label[there] = f"{label[here]}{way}{e.prop}#{used[sign]}"
                    used[sign] += 1
        for var, text in label.items():
            names.setdefault(text, g.nodes[var])
        for e in g.edges:
            united.setdefault((label[e.subj], e.prop, label[e.obj]), []).append(e.weight)
    entities = [f"?{i}" for i in range(arity)]
    merged = [(s, p, o, len(w) * max(w)) for (s, p, o), w in united.items()]
    if how == "intersect":
        common = [(s, p, o, len(w) * max(w)) for (s, p, o), w in united.items() if len(w) == len(intents)]
        merged = common if connects(common, entities) else merged
    if len(merged) > m:
        merged = [(s, p, o, w) for s, p, o, w in _grow(sorted(merged, key=lambda e: (-e[3], e[:3])), entities, m, None, 2)]
    out = as_intent(merged, entities)
    real = tuple(names.get(n, n) for n in out.nodes)
    return IntentGraph(real, arity, out.edges, tuple(x for g in intents for x in g.examples), tuple(r.partition(":")[0] for r in real))
