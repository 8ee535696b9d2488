import itertools
import random

import pytest

from tuplescout.operators.surroundings import DisconnectedExample
from tuplescout.plans.evaluate import Evaluator
from tuplescout.plans.explore import Ranking, best_first, breadth_first, compare, exact_match, exhaustive, witnesses
from tuplescout.plans.intent import IntentEdge, IntentGraph, as_intent, connects, intent_graph, merge_intents
from tuplescout.plans.lattice import Bounds, RelaxationLattice
from tuplescout.sources.graph import DataGraph


def five() -> IntentGraph:
    """J q1-q2, K pendant on q1, M x-q2, N q1-x, T pendant on q2 with weights 5, 4, 3, 2, 1."""
    e = [(0, "J", 1, 5.0), (0, "K", 2, 4.0), (3, "M", 1, 3.0), (0, "N", 3, 2.0), (1, "T", 4, 1.0)]
    return IntentGraph(("q1", "q2", "a", "x", "b"), 2, tuple(IntentEdge(*x) for x in e), (("q1", "q2"),), ("k",) * 5)


def mask(letters: str) -> int:
    return sum(1 << "JKMNT".index(c) for c in letters)


def test_five_edge_lattice():
    lattice = RelaxationLattice(five())
    patterns = lattice.patterns()
    assert len(patterns) == 20
    assert [sum(p.bit_count() == k for p in patterns) for k in range(1, 6)] == [1, 5, 8, 5, 1]
    assert set(lattice.cores()) == {mask("J"), mask("MN")}
    for p in patterns:
        assert p in lattice.cores() or any(s in patterns for s in lattice.subs(p))
        assert all(lattice.score(s) >= lattice.score(p) for s in lattice.supers(p))


def test_bounds_worked_example():
    lattice = RelaxationLattice(five())
    b = Bounds(lattice)
    assert all(b.bound(p) == 15 for p in lattice.patterns())
    b.prune(mask("JK"))
    assert [b.bound(mask(x)) for x in ("J", "JM", "JN", "JT", "MN", "KMN")] == [11, 11, 11, 11, 11, 10]
    assert sum(not b.pruned(p) for p in lattice.patterns()) == 12
    b.prune(mask("JM"))
    assert [b.bound(mask(x)) for x in ("J", "JN", "JT", "MN", "KMN")] == [8, 8, 8, 10, 10]
    assert sum(not b.pruned(p) for p in lattice.patterns()) == 8


def random_intent(rng, m):
    arity, n = rng.choice([1, 2, 2, 3]), rng.randrange(3, 6)
    edges = {(rng.randrange(n), f"p{rng.randrange(3)}", rng.randrange(n)) for _ in range(m)}
    edges = [(f"n{a}", p, f"n{b}", round(rng.random(), 3)) for a, p, b in edges if a != b]
    names = [f"n{i}" for i in range(arity)]
    return as_intent(edges, names) if connects(edges, names) else None


def test_bounds_and_cores_against_brute_force():
    rng = random.Random(1)
    for _ in range(150):
        intent = random_intent(rng, 7)
        if intent is None:
            continue
        lattice = RelaxationLattice(intent)
        valid = [x for x in range(1, intent.full + 1) if lattice.valid(x)]
        assert lattice.patterns() == sorted(valid, key=lambda x: (x.bit_count(), x))
        assert set(lattice.cores()) == {v for v in valid if not any(w != v and w & v == w for w in valid)}
        for literal in (False, True):
            b, last = Bounds(lattice, literal), {v: 1e9 for v in valid}
            for _ in range(6):
                v = rng.choice(valid)
                (b.prune if rng.random() < 0.4 else b.done)(v)
                for x in valid:
                    left = [lattice.score(y) for y in valid if y & x == x and not b.pruned(y) and (literal or y not in b.evaluated)]
                    assert b.bound(x) == pytest.approx(max(left, default=-1.0))
                    assert b.bound(x) <= last[x] + 1e-12
                    last[x] = b.bound(x)


def test_intent_strategies():
    rng = random.Random(2)
    for _ in range(60):
        nodes = [f"n{i}" for i in range(6)]
        edges = list({(rng.choice(nodes), f"p{rng.randrange(3)}", rng.choice(nodes)): 0 for _ in range(12)})
        edges = [(s, p, o, rng.random()) for s, p, o in edges if s != o]
        names = ["n0", "n1"]
        if not connects([e for e in edges], names):
            continue
        best = intent_graph(edges, names, 4, "exact")
        for strategy in ("grow", "sweep", "split"):
            g = intent_graph(edges, names, 4, strategy, None)
            real = [(g.nodes[e.subj], e.prop, g.nodes[e.obj], e.weight) for e in g.edges]
            assert connects(real, names)
            if len(real) <= 4 and len(best.edges) >= len(real):
                assert g.score(g.full) <= best.score(best.full) + 1e-9 or len(best.edges) < 4


def test_intent_limits():
    e = [("a", "p", "b", 1.0), ("c", "p", "d", 1.0)]
    with pytest.raises(DisconnectedExample):
        intent_graph(e, ["a", "d"], 3)
    for m in (0, 63):
        with pytest.raises(ValueError):
            intent_graph(e, ["a", "b"], m)
    hub = [("a", "p", "b", 1.0)] + [("b", "q", f"t{i}", 0.9) for i in range(5)] + [("a", "r", "z", 0.1)]
    assert [x.prop for x in intent_graph(hub, ["a", "b"], 3).edges] == ["p", "q", "r"]
    assert [x.prop for x in intent_graph(hub, ["a", "b"], 3, max_twins=None).edges] == ["p", "q", "q"]


def test_merge_of_copies_scales_weights():
    g = as_intent([("k:a", "p", "k:b", 2.0), ("k:b", "q", "k:x", 1.0), ("k:a", "q", "k:y", 0.5)], ["k:a", "k:b"])
    m = merge_intents([g, g, g], 10)
    assert sorted((e.prop, e.weight) for e in m.edges) == sorted((e.prop, 3 * e.weight) for e in g.edges)
    other = as_intent([("k:c", "p", "k:d", 4.0), ("k:d", "r", "k:z", 1.0)], ["k:c", "k:d"])
    both = merge_intents([g, other], 10)
    assert {(e.prop, e.weight) for e in both.edges} == {("p", 8.0), ("q", 1.0), ("q", 0.5), ("r", 1.0)}
    assert [(e.prop, e.weight) for e in merge_intents([g, other], 10, "intersect").edges] == [("p", 8.0)]
    with pytest.raises(ValueError):
        merge_intents([g, as_intent([("k:a", "p", "k:b", 1.0)], ["k:a"])], 3)


@pytest.fixture(scope="module")
def toy(spark):
    rng = random.Random(3)
    rows = {(f"n{rng.randrange(9)}", p, f"n{rng.randrange(9)}") for p in ("p", "q", "r") for _ in range(16)}
    rows |= {("n0", "p", "n1"), ("n0", "q", "n2"), ("n1", "r", "n2"), ("n1", "q", "n3")}
    rows = sorted(r for r in rows if r[0] != r[2])
    graph = DataGraph.from_triples(spark.createDataFrame(rows * 3 + [(None, "p", "n1")], "subj string, prop string, obj string"))
    return graph, rows


INTENT = as_intent([("n0", "p", "n1", 0.4), ("n0", "q", "n2", 0.3), ("n1", "r", "n2", 0.2), ("n1", "q", "n3", 0.7)], ["n0", "n1"])


def brute(rows, intent, injective=True):
    """Best score of each answer by trying all bindings."""
    lattice, best, nodes = RelaxationLattice(intent), {}, sorted({x for s, _, o in rows for x in (s, o)})
    have = set(rows)
    for binding in itertools.product(nodes, repeat=len(intent.nodes)):
        for x in lattice.patterns():
            used = sorted({v for i, e in enumerate(intent.edges) if x >> i & 1 for v in (e.subj, e.obj)})
            if injective and len({binding[v] for v in used}) < len(used):
                continue
            if all((binding[e.subj], e.prop, binding[e.obj]) in have for i, e in enumerate(intent.edges) if x >> i & 1):
                a = tuple(binding[: intent.arity])
                best[a] = max(best.get(a, 0), lattice.score(x))
    return best


@pytest.mark.parametrize("injective", [True, False])
def test_exploration_equals_brute_force(toy, injective):
    graph, rows = toy
    want = brute(rows, INTENT, injective)
    want.pop(("n0", "n1"))
    want = sorted(((a, s) for a, s in want.items()), key=lambda r: (-r[1], r[0]))[:12]
    close = lambda r: [(a, pytest.approx(s)) for a, s, _ in r.rows]
    assert want == close(exhaustive(graph, INTENT, 12, injective=injective))
    assert want == close(breadth_first(graph, INTENT, 12, injective=injective))
    for options in ({}, {"bound": "literal"}, {"tie": "shallow"}, {"batch": 3}, {"rewrites": ()}, {"rewrites": ("live",)}, {"reuse": False}, {"probe_choice": "first"}, {"materialize": "checkpoint"}, {"materialize": "persist"}):
        r = best_first(graph, INTENT, 12, injective=injective, **options)
        assert want == close(r) and r.exact, options


def test_witness_and_explain(toy):
    graph, rows = toy
    r = best_first(graph, INTENT, 3)
    edges = witnesses(r).collect()
    assert {(e.subj, e.prop, e.obj) for e in edges} <= set(rows)
    for rank, (answer, score, m) in enumerate(r.rows, 1):
        mine = [e for e in edges if e.rank == rank]
        assert len(mine) == m.bit_count() and sum(e.weight for e in mine) == pytest.approx(score)
        assert {answer[0], answer[1]} <= {x for e in mine for x in (e.subj, e.obj)}
        assert len(compare(INTENT, m)["missing"]) == 4 - m.bit_count()
    assert [x.score for x in r.explain().orderBy("rank").collect()] == [s for _, s, _ in r.rows]
    assert r.bound_trace().count() == r.stats["evaluated"]
    assert "digraph" in INTENT.to_dot() and '"arity": 2' in INTENT.to_json()
    assert witnesses(r, [1], every=True).select("no").distinct().count() >= 1


def test_limits_of_a_search(toy):
    graph, _ = toy
    with pytest.raises(ValueError):
        best_first(graph, INTENT, 0)
    assert len(best_first(graph, INTENT, 1000).rows) < 1000
    r = best_first(graph, INTENT, 3, budget={"jobs": 1})
    assert not r.exact and r.stats["evaluated"] == 1
    kept = best_first(graph, INTENT, 3, keep_examples=True)
    assert (("n0", "n1"), pytest.approx(1.6)) in [(a, s) for a, s, _ in kept.rows]
    many = best_first(graph, INTENT, 2, ties="all")
    assert isinstance(many, Ranking) and len(many.rows) >= 2
    assert exact_match(graph, INTENT).count() >= 1


def test_explain_tells_a_cut_search(toy):
    graph, _ = toy
    cut = best_first(graph, INTENT, 3, budget={"jobs": 1})
    rows = cut.explain().collect()
    assert rows and all(r.exact is False and r.open_bound == cut.stats["open_bound"] > 0 for r in rows)
    whole = best_first(graph, INTENT, 3)
    assert all(r.exact and r.open_bound < whole.rows[-1][1] for r in whole.explain().collect())


def test_scenario_queries_have_no_budget(monkeypatch):
    from tuplescout.workloads import keys_graph

    asked = []

    class Asked:
        def explain(self):
            return None

    def scenario(name, spark, sf_dir, **options):
        asked.append((name, options))
        return Asked()

    monkeypatch.setattr(keys_graph, "scenario", scenario)
    for k in "abcd":
        keys_graph.QUERIES["scenario_" + k](None, "")
    assert asked == [(f"W-{k}", {"m": 6, "k": 20}) for k in "ABCD"]


def test_pinned_node(toy):
    graph, rows = toy
    e = Evaluator(graph, INTENT, reuse=False, pin={INTENT.nodes.index("n2"): graph.node_id("n2")})
    got = {tuple(r) for r in graph.named(e.answers(INTENT.full), "a0", "a1").collect()}
    have = set(rows)
    want = {(a, b) for a in {s for s, _, _ in rows} for b in {s for s, _, _ in rows} if (a, "p", b) in have and (a, "q", "n2") in have and (b, "r", "n2") in have
            and any(s == b and p == "q" and o not in (a, b, "n2") for s, p, o in rows) and len({a, b, "n2"}) == 3}
    assert got == want


def test_twins_cost_few_patterns_and_change_nothing(spark):
    rng = random.Random(5)
    rows = sorted({(f"n{rng.randrange(6)}", "p", f"n{rng.randrange(6)}") for _ in range(12)} | {(f"n{rng.randrange(6)}", "q", f"m{rng.randrange(5)}") for _ in range(14)} | {("n0", "p", "n1"), ("n0", "q", "m1"), ("n0", "q", "m2"), ("n0", "q", "m3")})
    rows = [r for r in rows if r[0] != r[2]]
    graph = DataGraph.from_triples(spark.createDataFrame(rows, "subj string, prop string, obj string"))
    intent = as_intent([("n0", "p", "n1", 1.0), ("n0", "q", "m1", 0.3), ("n0", "q", "m2", 0.2), ("n0", "q", "m3", 0.1)], ["n0", "n1"])
    assert len(RelaxationLattice(intent).patterns()) == 8 and len(RelaxationLattice(intent, True).patterns()) == 4, intent.nodes
    a, b = (best_first(graph, intent, 6, twins=t) for t in ("canonical", "raw"))
    assert [(x, pytest.approx(s)) for x, s, _ in a.rows] == [(x, s) for x, s, _ in b.rows]


def test_cut_intents_equal_uncut_ones(spark):
    """A light path between two entities stays among heavier edges, whatever the limit of edges that are collected."""
    import random

    from tuplescout.plans.intent import intent_graph, intent_of

    rng = random.Random(3)
    star = [("a", "p", f"n{i}", 5.0 + i) for i in range(20)] + [("a", "q", "x", 0.1), ("x", "r", "b", 0.1)]
    cases = [(star, ["a", "b"]), (star, ["a"])]
    for _ in range(4):
        nodes = [f"v{i}" for i in range(14)]
        edges = {(rng.choice(nodes), rng.choice("pq"), rng.choice(nodes)): rng.choice([0.5, 1.0, 1.0, 2.0]) for _ in range(60)}
        cases.append(([(*k, w) for k, w in edges.items() if k[0] != k[2]], rng.sample(nodes, 2)))
    for edges, entities in cases:
        df = spark.createDataFrame(edges, "subj string, prop string, obj string, weight double")
        for m, twins in ((4, 1), (9, 2)):
            assert intent_of(df, entities, m, max_twins=twins, d=3, most=5) == intent_graph(edges, entities, m, max_twins=twins, d=3)


def test_match_does_not_multiply_a_hubs_crowds(spark, monkeypatch):
    """40 customers and 40 suppliers of one nation, three orders: no join makes the 1,600 pairs."""
    from tuplescout.operators.baselines import PatternSpec, match
    from tuplescout.plans.evaluate import Evaluator
    from tuplescout.sources.graph import DataGraph

    rows = [(f"c{i}", "cn", "n") for i in range(40)] + [(f"s{i}", "sn", "n") for i in range(40)]
    rows += [(f"o{i}", "by", f"c{i}") for i in range(3)] + [(f"o{i}", "of", f"s{i + 5}") for i in range(3)]
    g, sizes, merged = DataGraph.from_triples(spark.createDataFrame(rows, "subj string, prop string, obj string")), [], Evaluator._merged
    monkeypatch.setattr(Evaluator, "_merged", lambda self, a, b, later: (sizes.append((out := merged(self, a, b, later)).df.count()), out)[1])
    p = PatternSpec("c", "s").edge("c", "cn", "n").edge("s", "sn", "n").edge("o", "by", "c").edge("o", "of", "s")
    assert sorted(map(tuple, match(g, p).collect())) == [(f"c{i}", f"s{i + 5}") for i in range(3)]
    assert max(sizes) <= 120


def test_answers_alone_equal_those_of_stored_rows(spark, monkeypatch):
    """Two customers of a nation, each with an order, that need only differ: a few of each are enough, down to none."""
    from tuplescout.operators.baselines import PatternSpec
    from tuplescout.plans import evaluate
    from tuplescout.plans.explore import best_first
    from tuplescout.plans.lattice import RelaxationLattice
    from tuplescout.sources.graph import DataGraph

    rows = [(f"c{i}", "cn", f"n{i % 3}") for i in range(7)] + [(f"c{i}", "cs", f"g{i % 2}") for i in range(7)] + [(f"o{i}", "by", f"c{i % 4}") for i in range(6)] + [("o0", "by", "c5")]
    g = DataGraph.from_triples(spark.createDataFrame(rows, "subj string, prop string, obj string"))
    g.kinds = {"cn": ("customer", "nation"), "cs": ("customer", "segment"), "by": ("order", "customer")}
    spec = PatternSpec("c", "n", "g").edge("c", "cn", "n").edge("d", "cn", "n").edge("d", "cs", "g").edge("o", "by", "c").edge("p", "by", "d")
    intent = spec.intent(g)
    masks = RelaxationLattice(intent).patterns()
    for keyed in (frozenset(), frozenset({"cn", "cs"})):
        g.keyed = keyed
        for mask in masks:
            got = sorted(map(tuple, evaluate.Evaluator(g, intent, reuse=False).bindings(mask).collect()))
            assert got == sorted(map(tuple, evaluate.Evaluator(g, intent, rewrites=(), reuse=False).plan(mask).select("v0", "v1", "v2").distinct().collect()))
    monkeypatch.setattr(best_first.__globals__["Evaluator"], "answer_kinds", lambda self: {})
    stored = best_first(g, intent, 5).rows
    monkeypatch.setattr(evaluate, "MOST_ROWS", 0)
    alone = best_first(g, intent, 5)
    assert alone.rows == stored and stored


@pytest.mark.parametrize("listed", [64, 1])
def test_wide_patterns_answers_are_not_shuffled(spark, monkeypatch, listed):
    """All customers and suppliers of a nation are answers; those with orders are found from the orders' side."""
    from tuplescout.operators.baselines import PatternSpec
    from tuplescout.plans import explore

    rng = random.Random(7)
    rows = {(f"c{i}", "cn", f"n{i % 3}") for i in range(30)} | {(f"s{i}", "sn", f"n{i % 4}") for i in range(24)}
    rows |= {(f"o{i}", "by", f"c{rng.randrange(12)}") for i in range(80)} | {(f"o{rng.randrange(80)}", "of", f"s{rng.randrange(24)}") for _ in range(160)} | {(f"c{i}", "buys", "k") for i in range(0, 30, 2)}
    by = {o: c for o, p, c in sorted(rows) if p == "by"}
    rows = {r for r in rows if r[1] != "by"} | {(o, "by", c) for o, c in by.items()}
    g = DataGraph.from_triples(spark.createDataFrame(sorted(rows), "subj string, prop string, obj string"))
    g.kinds = {"cn": ("customer", "nation"), "sn": ("supplier", "nation"), "by": ("order", "customer"), "of": ("order", "supplier"), "buys": ("customer", "key")}
    g.keyed = frozenset({"cn", "sn", "by"})
    monkeypatch.setattr(Evaluator, "answer_kinds", lambda self: {})
    intent = PatternSpec("c", "s").edge("c", "cn", "n").edge("s", "sn", "n").edge("o", "by", "c").edge("o", "of", "s").edge("c", "buys", "k").intent(g)
    want = sorted(map(tuple, explore.exhaustive_answers(g, intent).collect()))
    monkeypatch.setattr(explore, "WIDE_ROWS", 0)
    monkeypatch.setattr(explore, "LISTED", listed)
    found = explore.exhaustive_answers(g, intent, digits=6)
    assert sorted(map(tuple, found.collect())) == want and len({r[:2] for r in want}) == len(want) > 100
    cuts = found._jdf.queryExecution().optimizedPlan().toString()
    assert "have" in cuts and "Round" not in cuts


def test_a_tuple_of_two_searches_is_discovered_once(monkeypatch):
    from tuplescout.workloads import intents

    asked, merged = [], []
    monkeypatch.setattr(intents, "discovered", lambda graph, names, *more: (asked.append(tuple(names)), tuple(names))[1])
    monkeypatch.setattr(intents, "merge_intents", lambda found, m, how: (merged.append(found), "both")[1])
    monkeypatch.setattr(intents, "best_first", lambda graph, intent, k, **options: (intent, options))
    known = {}
    assert intents.search(None, [["a", "b"]], known=known) == (("a", "b"), {})
    assert intents.search(None, [["a", "b"], ["c", "d"]], known=known) == ("both", {})
    assert asked == [("a", "b"), ("c", "d")] and merged == [[("a", "b"), ("c", "d")]]
