"""Exploring the lattice: best-first with bounds, and the baselines without."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from functools import reduce
from math import log
from time import perf_counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplescout.plans.evaluate import Evaluator
from tuplescout.plans.intent import IntentGraph
from tuplescout.plans.lattice import Bounds, RelaxationLattice
from tuplescout.session import stored
from tuplescout.sources.graph import DataGraph


@dataclass
class Ranking:
    """Answers by (score descending, names ascending): rank, names, score, mask of the best pattern."""

    graph: DataGraph
    intent: IntentGraph
    rows: list[tuple[tuple[str, ...], float, int]]
    stats: dict = field(default_factory=dict)
    trace: list[tuple[int, float, float, int]] = field(default_factory=list)  # mask, score, bound, answers
    exact: bool = True
    costs: list[tuple[int, int, int, int, int]] = field(default_factory=list)

    def to_df(self, names: list[str] | None = None) -> DataFrame:
        names = names or [f"a{i}" for i in range(self.intent.arity)]
        rows = [(r, *answer, float(score), mask) for r, (answer, score, mask) in enumerate(self.rows, 1)]
        return self.graph.spark.createDataFrame(rows, "rank long, " + ", ".join(f"`{n}` string" for n in names) + ", score double, mask long")

    def explain(self) -> DataFrame:
        """Scores with their share of the intent's total, and the edges that each answer lacks.

        exact is false if a budget stopped the search; open_bound is the best score that an unevaluated pattern can have
        (-1: none is left; null: the search has no bounds)."""
        total = self.intent.score(self.intent.full)
        label = lambda e: f"{self.intent.nodes[e.subj]} {e.prop} {self.intent.nodes[e.obj]}"
        rows = [(r, list(a), float(s), float(s / total if total else 0.0), [label(e) for i, e in enumerate(self.intent.edges) if mask >> i & 1], [label(e) for i, e in enumerate(self.intent.edges) if not mask >> i & 1], self.exact, self.stats.get("open_bound"))
                for r, (a, s, mask) in enumerate(self.rows, 1)]
        return self.graph.spark.createDataFrame(rows, "rank long, answer array<string>, score double, share double, matched array<string>, missing array<string>, exact boolean, open_bound double")

    def cost_table(self) -> DataFrame:
        """What each evaluated pattern took: rows of its probe side and of its build side, rows and bytes stored."""
        return self.graph.spark.createDataFrame(self.costs, "mask long, probe_rows long, build_rows long, rows_stored long, bytes_stored long")

    def bound_trace(self) -> DataFrame:
        return self.graph.spark.createDataFrame([(i, m, float(s), float(b), n) for i, (m, s, b, n) in enumerate(self.trace)], "step long, mask long, score double, bound double, answers long")


def compare(intent: IntentGraph, mask: int) -> dict[str, list[int]]:
    """Positions of matched and missing intent edges."""
    return {"matched": [i for i in range(len(intent.edges)) if mask >> i & 1], "missing": [i for i in range(len(intent.edges)) if not mask >> i & 1]}


def _checked(k: int) -> None:
    if k < 1:
        raise ValueError("k must be at least 1")


def best_first(graph: DataGraph, intent: IntentGraph, k: int = 20, *, bound: str = "open", tie: str = "deep", batch: int = 1, budget: dict | None = None,
               ties: str = "cut", keep_examples: bool = False, twins: str = "canonical", **options) -> Ranking:
    """The k best answers, evaluating patterns upwards from the cores in order of their bounds.

    Stops once k answers score above every bound that is left. batch evaluates that many of the best candidates at
    once. budget (jobs, rows or seconds) stops early and marks the ranking as not exact."""
    _checked(k)
    lattice, evaluator, began = RelaxationLattice(intent, twins == "canonical"), Evaluator(graph, intent, **options), perf_counter()
    bounds = Bounds(lattice, literal=bound == "literal")
    candidates, held, trace, cores = set(lattice.cores()), {}, [], lattice.cores()
    examples = [] if keep_examples else [tuple(x) for x in intent.examples]
    exact, empties = True, 0

    def order(mask: int) -> tuple:
        return (bounds.bound(mask), *((mask.bit_count(), lattice.score(mask)) if tie == "deep" else (-mask.bit_count(), lattice.score(mask))), -mask)

    def kth() -> float | None:
        best = sorted((s for s, _ in held.values()), reverse=True)
        return best[k - 1] if len(best) >= k else None

    while candidates:
        top = max(bounds.bound(c) for c in candidates)
        if top < 0:
            break
        if (least := kth()) is not None and least > top:
            break
        if budget and (evaluator.stats["patterns"] >= budget.get("jobs", 1 << 60) or evaluator.stats["rows"] >= budget.get("rows", 1 << 60) or perf_counter() - began >= budget.get("seconds", 1e18)):
            exact = False
            break
        chosen = sorted((c for c in candidates if bounds.bound(c) >= 0), key=order, reverse=True)[:batch]
        if batch > 1:
            with ThreadPoolExecutor(batch) as pool:
                rows = list(pool.map(evaluator.evaluate, chosen))
        else:
            rows = [evaluator.evaluate(c) for c in chosen]
        for mask, n in zip(chosen, rows):
            candidates.discard(mask)
            trace.append((mask, lattice.score(mask), bounds.bound(mask), n))
            bounds.done(mask)
            if n == 0:
                empties += 1
                bounds.prune(mask)
                evaluator.forget(mask)
                candidates = {c for c in candidates if not bounds.pruned(c)}
                continue
            for answer in _fetch(graph, evaluator, mask, k, held, examples):
                if answer not in examples and held.get(answer, (-1.0, 0))[0] < lattice.score(mask):
                    held[answer] = (lattice.score(mask), mask)
            candidates |= {s for s in lattice.supers(mask) if s not in bounds.evaluated and not bounds.pruned(s)}
        for mask in [m for m in evaluator.held if all(s in bounds.evaluated or bounds.pruned(s) for s in lattice.supers(m))]:
            evaluator.forget(mask)  # nothing above needs it any more
    ranked = sorted(((a, s, m) for a, (s, m) in held.items()), key=lambda r: (-r[1], r[0]))
    if ties == "all" and len(ranked) > k:
        ranked = [r for r in ranked if r[1] >= ranked[k - 1][1]]
    else:
        ranked = ranked[:k]
    evaluator.close()
    left = max([bounds.bound(c) for c in candidates], default=-1.0)
    stats = {"evaluated": len(trace), "empty": empties, "cores": len(cores), "rows_stored": evaluator.stats["rows"], "seconds": perf_counter() - began, "open_bound": float(left)}
    return Ranking(graph, intent, ranked, stats, trace, exact, evaluator.costs)


def _fetch(graph: DataGraph, evaluator: Evaluator, mask: int, k: int, held: dict, examples: list) -> list[tuple[str, ...]]:
    """Of a pattern's answers: those among the best k so far, and the first k + examples others by name.

    That is enough: an answer left out has k others with its score or more, and an earlier name, ahead of it."""
    arity = evaluator.intent.arity
    columns = [f"a{i}" for i in range(arity)]
    answers = graph.named(evaluator.answers(mask), *columns, kinds=evaluator.answer_kinds())
    best = sorted(held, key=lambda a: (-held[a][0], a))[:k]
    ahead = answers.limit(0)
    if best:
        known = F.broadcast(graph.spark.createDataFrame(best, ", ".join(f"{c} string" for c in columns)))  # at most k rows
        ahead = answers.join(known, columns, "left_semi")
        answers = answers.join(known, columns, "left_anti")
    rows = ahead.unionByName(answers.orderBy(*columns).limit(k + len(examples))).collect()
    return [tuple(r) for r in rows]


#: A pattern of more answers, by an estimate, is joined with the others' answers before its own are made.
WIDE_ROWS = 5_000_000
#: Answers of the wide pattern that one task makes, about; known answers of a row that are looked for in a list.
TASK_ROWS, LISTED = 4_000_000, 64


def exhaustive_answers(graph: DataGraph, intent: IntentGraph, digits: int | None = None, **options) -> DataFrame:
    """Baseline: every pattern from scratch, without bounds or reuse; each answer with its best score, rounded to digits.

    Patterns that differ only in tests at answer variables are one relation with the tests' outcomes. The widest relation's
    answers (all pairs of a nation, say) are not shuffled: see `_beside`."""
    lattice, evaluator = RelaxationLattice(intent), Evaluator(graph, intent, reuse=False, **options)
    columns = [f"a{i}" for i in range(intent.arity)]
    ranked = sorted(lattice.patterns(), key=lambda m: (lattice.score(m), m))
    if not ranked:
        return graph.spark.createDataFrame([], ", ".join(f"{c} string" for c in columns) + ", score double, mask long")
    groups: dict[int, list[tuple[int, dict[int, int]]]] = {}
    for at, mask in enumerate(ranked):
        core, tests = evaluator.core(mask)
        groups.setdefault(core, []).append((at, tests))
    marks = {core: {i: a for _, tests in members for i, a in tests.items()} for core, members in groups.items()}
    halves = {core: h for core in groups if (h := evaluator.halves(core, marks[core])) is not None and h[0].joined(h[1]) > WIDE_ROWS}
    wide = max(halves, key=lambda core: halves[core][0].joined(halves[core][1]), default=None)

    def best_of(members: list[tuple[int, dict[int, int]]]) -> Column:
        met = [F.when(reduce(lambda x, y: x & y, (F.col(f"m{i}") for i in tests), F.lit(True)), F.lit(at)).otherwise(F.lit(-1)) for at, tests in members]
        return (F.greatest(*met) if len(met) > 1 else met[0]).alias("at")

    parts = []
    for core, members in groups.items():
        if core != wide:
            parts.append(evaluator.bindings(core, marks[core]).select(*[F.col(f"v{i}").alias(f"a{i}") for i in range(intent.arity)], best_of(members)))
    best = reduce(DataFrame.unionByName, parts).groupBy(*columns).agg(F.max("at").alias("at")) if parts else graph.spark.createDataFrame([], ", ".join(f"{c} long" for c in columns) + ", at int")
    kinds = evaluator.answer_kinds()
    if wide is None:
        out = graph.named(best, *columns, kinds=kinds)
    else:
        known, others = _beside(evaluator, best, halves[wide], best_of(groups[wide]), columns, kinds)
        out = graph.named(known, *columns, kinds=kinds).unionByName(others)
    of = lambda values: F.element_at(F.array(*values), F.col("at") + 1)
    scores = [F.lit(float(lattice.score(m))) for m in ranked]
    return out.select(*columns, of([F.round(s, digits) for s in scores] if digits is not None else scores).alias("score"), of([F.lit(m) for m in ranked]).cast("long").alias("mask"))


def _beside(evaluator: Evaluator, best: DataFrame, halves: tuple, at: Column, columns: list[str], kinds: dict[str, str]) -> tuple[DataFrame, DataFrame]:
    """(answers of the other patterns, with the better of both places; named answers of the wide pattern alone).

    The wide pattern's answers are rows of a join of two relations, each one once. Those that others have are found from
    the others' side. A row of the larger relation lists which of its answers these are, and the join leaves them out; rows
    of longer lists are joined apart, and theirs are taken away by a join. So what is shuffled are the other answers."""
    graph, (large, small) = evaluator.graph, halves
    name = lambda v: f"v{v}"
    shared = [name(v) for v in large.ends if v in small.ends]
    own = [v for v in large.ends if v < evaluator.intent.arity]
    added = next(v for v in small.ends if v < evaluator.intent.arity and v not in large.ends)
    keys, new = [name(v) for v in own], [v for v in small.ends if v not in large.ends]
    near = lambda df: F.broadcast(df) if small.broadcast else df
    best, _ = stored(best, "answers")
    rows = best.select(*[F.col(c).alias(name(c[1:])) for c in columns])
    both = evaluator._differ(rows.join(large.df, keys).join(near(small.df), [*shared, name(added)]), new)
    both, _ = stored(both.select(*[F.col(name(c[1:])).alias(c) for c in columns], at), "both")
    known = best.unionByName(both.select(*best.columns)).groupBy(*columns).agg(F.max("at").alias("at"))
    listed = both.groupBy(*[F.col(f"a{v}").alias(name(v)) for v in own]).agg(F.count(F.lit(1)).alias("n_have"), F.slice(F.collect_list(f"a{added}"), 1, LISTED).alias("have"))

    def named(df: DataFrame, answers: list[int]) -> DataFrame:
        return graph.named(df.select("*", *[F.col(name(v)).alias(f"a{v}") for v in answers]), *[f"a{v}" for v in answers], kinds=kinds)

    tasks = max(1, large.joined(small) // TASK_ROWS)
    left = named(large.df, own).join(listed, keys, "left").repartition(tasks, F.xxhash64(*keys))
    right = near(named(small.df, [added]))
    few = left.where(F.col("n_have").isNull() | (F.col("n_have") <= LISTED)).join(right, shared)
    few = evaluator._differ(few, new).where(F.col("have").isNull() | ~F.array_contains("have", F.col(name(added))))
    many = evaluator._differ(left.where(F.col("n_have") > LISTED).join(right, shared), new)
    many = many.join(both.select(*[F.col(c).alias(name(c[1:])) for c in columns]), [name(c[1:]) for c in columns], "left_anti")
    return known, few.select(*columns, at).unionByName(many.select(*columns, at))


def exhaustive(graph: DataGraph, intent: IntentGraph, k: int = 20, keep_examples: bool = False, **options) -> Ranking:
    _checked(k)
    columns = [f"a{i}" for i in range(intent.arity)]
    examples = [] if keep_examples else list(intent.examples)
    rows = exhaustive_answers(graph, intent, **options).orderBy(F.desc("score"), *columns).limit(k + len(examples)).collect()
    ranked = [(tuple(r[c] for c in columns), r["score"], r["mask"]) for r in rows]
    return Ranking(graph, intent, [r for r in ranked if r[0] not in examples][:k], {"evaluated": len(RelaxationLattice(intent).patterns())})


def breadth_first(graph: DataGraph, intent: IntentGraph, k: int = 20, **options) -> Ranking:
    """Baseline: level by level with reuse of stored rows and pruning above empty patterns, but no bounds."""
    _checked(k)
    lattice, evaluator, held, trace = RelaxationLattice(intent), Evaluator(graph, intent, **options), {}, []
    empty, level, done = [], sorted(lattice.cores()), set()
    while level:
        following = set()
        for mask in level:
            if mask in done or any(mask & e == e for e in empty):
                continue
            done.add(mask)
            n = evaluator.evaluate(mask)
            trace.append((mask, lattice.score(mask), lattice.score(mask), n))
            if not n:
                empty.append(mask)
                continue
            for answer in _fetch(graph, evaluator, mask, k, held, list(intent.examples)):
                if answer not in intent.examples and held.get(answer, (-1.0, 0))[0] < lattice.score(mask):
                    held[answer] = (lattice.score(mask), mask)
            following |= set(lattice.supers(mask))
        level = sorted(following, key=lambda x: (x.bit_count(), x))
    evaluator.close()
    ranked = sorted(((a, s, m) for a, (s, m) in held.items()), key=lambda r: (-r[1], r[0]))[:k]
    return Ranking(graph, intent, ranked, {"evaluated": len(trace), "rows_stored": evaluator.stats["rows"]}, trace, costs=evaluator.costs)


def exact_match(graph: DataGraph, intent: IntentGraph, **options) -> DataFrame:
    """Baseline: the structured query a user would write, i.e. only the whole intent."""
    columns = [f"a{i}" for i in range(intent.arity)]
    evaluator = Evaluator(graph, intent, reuse=False, **options)
    return graph.named(evaluator.answers(intent.full), *columns, kinds=evaluator.answer_kinds())


def witnesses(ranking: Ranking, ranks: list[int] | None = None, every: bool = False, own: bool = False, **options) -> DataFrame:
    """rank, subj, prop, obj, weight: the matching sub-graph of each answer, with the intent's weights.

    Of several bindings of its best pattern the first by names is shown, or with every=True all, numbered. own adds the
    weight that each matching edge has itself, with its depth in the pattern."""
    graph, intent = ranking.graph, ranking.intent
    wanted = [(r, a, m) for r, (a, _, m) in enumerate(ranking.rows, 1) if ranks is None or r in ranks]
    parts = []
    for mask in sorted({m for _, _, m in wanted}):
        evaluator = Evaluator(graph, intent, rewrites=(), reuse=False, **options)
        ids_ = [(r, *map(graph.node_id, a)) for r, a, m in wanted if m == mask]
        answers = F.broadcast(graph.spark.createDataFrame(ids_, "rank long, " + ", ".join(f"v{i} long" for i in range(intent.arity))))  # the ranking's rows
        vars_ = [f"v{v}" for v in evaluator.vars_of(mask)]
        # the answers go in first, so every join starts from them
        df, rest, bound = answers, [i for i in range(len(intent.edges)) if mask >> i & 1], set(range(intent.arity))
        while rest:
            i = min((i for i in rest if {intent.edges[i].subj, intent.edges[i].obj} & bound), key=lambda i: (len({intent.edges[i].subj, intent.edges[i].obj} - bound), i))
            rest.remove(i)
            shared = [f"v{v}" for v in {intent.edges[i].subj, intent.edges[i].obj} & bound]
            df = df.join(evaluator._edge(i), shared).select("rank", *_all(df, intent, i))
            bound |= {intent.edges[i].subj, intent.edges[i].obj}
        df = _distinct_nodes(df, evaluator, vars_)
        names = [f"n{v}" for v in vars_]
        df = graph.named(df.select("rank", *vars_, *[F.col(v).alias(n) for v, n in zip(vars_, names)]), *names, kinds={f"n{v}": evaluator.kind(int(v[1:])) for v in vars_})
        first = df.groupBy("rank").agg(F.min(F.struct(*names, *vars_)).alias("b")).select("rank", F.lit(1).alias("no"), "b.*") if not every else df.withColumn("no", F.row_number().over(_by(names)))
        near = _depths(intent, mask)
        edges = [F.struct(F.col(f"nv{e.subj}").alias("subj"), F.lit(e.prop).alias("prop"), F.col(f"nv{e.obj}").alias("obj"), F.lit(float(e.weight)).alias("weight"),
                          F.col(f"v{e.subj}").alias("s"), F.col(f"v{e.obj}").alias("o"), F.lit(near[i]).alias("depth")) for i, e in enumerate(intent.edges) if mask >> i & 1]
        parts.append(first.select("rank", "no", F.inline(F.array(*edges))))
    if not parts:
        return graph.spark.createDataFrame([], "rank long, " + ("no int, " if every else "") + "subj string, prop string, obj string, weight double" + (", own_weight double" if own else ""))
    out = reduce(DataFrame.unionByName, parts)
    if own:
        out = _own_weights(graph, out)
    out = out.drop("s", "o", "depth")
    return out if every else out.drop("no")


def _depths(intent: IntentGraph, mask: int) -> dict[int, int]:
    """1 + hops to the nearest entity, for each edge of the pattern."""
    hops = {v: 0 for v in range(intent.arity)}
    used = [i for i in range(len(intent.edges)) if mask >> i & 1]
    for _ in used:
        for i in used:
            e = intent.edges[i]
            for a, b in ((e.subj, e.obj), (e.obj, e.subj)):
                if a in hops and hops[a] + 1 < hops.get(b, 1 << 20):
                    hops[b] = hops[a] + 1
    return {i: 1 + min(hops[intent.edges[i].subj], hops[intent.edges[i].obj]) for i in used}


def _own_weights(graph: DataGraph, edges: DataFrame) -> DataFrame:
    counts = graph.counts()
    total = sum(counts.values())
    rarity = graph.spark.createDataFrame([(p, log(total / n)) for p, n in counts.items() if n], "prop string, rarity double")
    outs = graph.out_counts(edges.select("prop", F.col("s").alias("subj")).distinct()).toDF("prop", "s", "n_out")
    ins = graph.in_counts(edges.select("prop", F.col("o").alias("obj")).distinct()).toDF("prop", "o", "n_in")
    e = edges.join(F.broadcast(rarity), "prop").join(outs, ["prop", "s"]).join(ins, ["prop", "o"])
    return e.withColumn("own_weight", F.col("rarity") / ((F.col("n_out") + F.col("n_in") - 1) * F.col("depth") * F.col("depth"))).drop("rarity", "n_out", "n_in")


def _by(columns: list[str]):
    from pyspark.sql import Window

    return Window.partitionBy("rank").orderBy(*columns)


def _all(df: DataFrame, intent: IntentGraph, i: int) -> list[str]:
    have = [c for c in df.columns if c != "rank"]
    return have + [c for v in (intent.edges[i].subj, intent.edges[i].obj) if (c := f"v{v}") not in have]


def _distinct_nodes(df: DataFrame, evaluator: Evaluator, columns: list[str]) -> DataFrame:
    if not evaluator.injective:
        return df
    kind = evaluator.kind
    tests = [F.col(a) != F.col(b) for i, a in enumerate(columns) for b in columns[i + 1 :] if kind(int(a[1:])) == kind(int(b[1:]))]
    return df.where(reduce(lambda x, y: x & y, tests)) if tests else df
