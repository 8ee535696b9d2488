"""Patterns as joins: one stored sub-pattern is the probe side, the pair table of one more edge the build side."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from math import prod

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tuplescout.plans.intent import IntentGraph
from tuplescout.session import BROADCAST_BYTES, dropped, materialized
from tuplescout.sources.graph import DataGraph

REWRITES = ("live", "semi")
#: A pattern whose plan has a join of more rows, by an estimate, is evaluated for its answers alone.
MOST_ROWS = 5_000_000


def column(var: int) -> str:
    return f"v{var}"


@dataclass
class _Part:
    """A relation of a plan: its variables with how many values each has about, its rows about, and its edges."""

    df: DataFrame
    ends: dict[int, int]
    rows: int
    edges: list[int]
    broadcast: bool

    def joined(self, other: _Part) -> int:
        """Rows of the join, about."""
        return self.rows * other.rows // prod(max(n, other.ends[v]) for v, n in self.ends.items() if v in other.ends)


def _hinted(part: _Part, name: str) -> DataFrame:
    df = part.df.select(name).distinct()
    return F.broadcast(df) if part.broadcast else df


@dataclass
class Evaluator:
    """Binding relations of an intent's patterns.

    Rewrites: `live` keeps only answer variables and ends of edges outside the pattern, and makes rows distinct;
    `semi` turns an edge to a leaf of the whole intent into an existence test, where no other variable can clash.
    injective: variables of one kind bind different nodes. pin: variables that keep their concrete node."""

    graph: DataGraph
    intent: IntentGraph
    injective: bool = True
    rewrites: tuple[str, ...] = REWRITES
    reuse: bool = True
    probe_choice: str = "smallest"
    pin: dict[int, int] = field(default_factory=dict)
    materialize: str = "parquet"
    held: dict[int, tuple[DataFrame, int]] = field(default_factory=dict)
    alone: dict[int, DataFrame] = field(default_factory=dict)  # answers of patterns whose rows are not stored
    costs: list[tuple[int, int, int, int, int]] = field(default_factory=list)  # mask, probe rows, build rows, rows and bytes stored
    stats: dict[str, int] = field(default_factory=lambda: {"patterns": 0, "rows": 0})

    def __post_init__(self):
        ends = [v for e in self.intent.edges for v in (e.subj, e.obj)]
        self._kinds = {v: self.graph.kinds[e.prop][side] for e in self.intent.edges if e.prop in self.graph.kinds for side, v in ((0, e.subj), (1, e.obj))}
        self.leaves = {v for v in set(ends) if ends.count(v) == 1 and v >= self.intent.arity}

    def kind(self, var: int) -> str:
        """Kind of the nodes that a variable can bind, from the labels at it."""
        return self._kinds.get(var) or self.intent.kind(var)

    def answer_kinds(self) -> dict[str, str]:
        return {f"a{v}": self.kind(v) for v in range(self.intent.arity)}

    def private(self, var: int) -> bool:
        """No other variable is of the same kind."""
        return sum(self.kind(v) == self.kind(var) for v in range(len(self.intent.nodes))) == 1

    def vars_of(self, mask: int) -> list[int]:
        return sorted({v for i, e in enumerate(self.intent.edges) if mask >> i & 1 for v in (e.subj, e.obj)})

    def existential(self, i: int) -> int | None:
        """The leaf of edge i if it may be tested for existence only."""
        e = self.intent.edges[i]
        for leaf in (e.subj, e.obj):
            if "semi" in self.rewrites and leaf in self.leaves and leaf not in self.pin and (not self.injective or self.private(leaf)):
                return leaf
        return None

    def live(self, mask: int) -> list[int]:
        """Variables of the pattern that later steps or the answer need."""
        gone = {self.existential(i) for i in range(len(self.intent.edges)) if mask >> i & 1}
        outside = {v for i, e in enumerate(self.intent.edges) if not mask >> i & 1 for v in (e.subj, e.obj)}
        kept = [v for v in self.vars_of(mask) if v not in gone]
        if "live" not in self.rewrites:
            return kept
        same = lambda v: self.injective and any(  # noqa: E731  a variable still to come must differ from it
            self.kind(w) == self.kind(v) for w in outside if w not in self.vars_of(mask))
        return [v for v in kept if v < self.intent.arity or v in outside or same(v)]

    def _edge(self, i: int) -> DataFrame:
        e = self.intent.edges[i]
        pairs = self.graph.edges(e.prop)
        if e.subj == e.obj:
            pairs = pairs.where("subj = obj")
        df = pairs.select(F.col("subj").alias(column(e.subj)), *([F.col("obj").alias(column(e.obj))] if e.obj != e.subj else []))
        for var, node in self.pin.items():
            if var in (e.subj, e.obj):
                df = df.where(F.col(column(var)) == F.lit(node))
        return df

    def _differ(self, df: DataFrame, new: list[int]) -> DataFrame:
        if not self.injective:
            return df
        have = [int(c[1:]) for c in df.columns if c.startswith("v")]
        clashes = [F.col(column(a)) != F.col(column(b)) for a in new for b in have if a != b and self.kind(a) == self.kind(b) and not (b in new and b < a)]
        return df.where(reduce(lambda a, b: a & b, clashes)) if clashes else df

    def step(self, probe: DataFrame | None, i: int) -> DataFrame:
        """One more edge joined to a probe relation (or the first edge alone)."""
        e, table = self.intent.edges[i], self._edge(i)
        if probe is None:
            return self._differ(table, [e.subj, e.obj])
        shared = [c for c in table.columns if c in probe.columns]
        leaf = self.existential(i)
        if leaf is not None and column(leaf) not in probe.columns and shared:
            return probe.join(self._sided(table.select(*shared), e.prop), shared, "left_semi")
        return self._differ(probe.join(self._sided(table, e.prop), shared), [v for v in (e.subj, e.obj) if column(v) not in probe.columns])

    def _sided(self, table: DataFrame, prop: str) -> DataFrame:
        """Broadcast hint by the counted size of the label's table; larger ones are left to the planner."""
        return F.broadcast(table) if self.graph.counts().get(prop, 0) * 16 <= BROADCAST_BYTES else table

    def probe(self, mask: int) -> int | None:
        """The stored sub-pattern that the pattern is joined from, if there is one."""
        held = [s for i in range(len(self.intent.edges)) if mask >> i & 1 and (s := mask & ~(1 << i)) in self.held] if self.reuse else []
        closes = lambda s: all(v in self.vars_of(s) for e in [self.intent.edges[(mask & ~s).bit_length() - 1]] for v in (e.subj, e.obj))
        return (min(held, key=lambda s: (not closes(s), self.held[s][1], s)) if self.probe_choice == "smallest" else held[0]) if held else None

    def plan(self, mask: int) -> DataFrame:
        """The pattern's bindings as a plan, from the best stored sub-pattern or from edges alone."""
        if (best := self.probe(mask)) is not None:
            df = self.step(self.held[best][0], (mask & ~best).bit_length() - 1)
        else:
            df = self._scratch(mask)
        keep = [column(v) for v in self.live(mask)]
        df = df.select(*[c for c in keep if c in df.columns])
        return df.distinct() if "live" in self.rewrites or "semi" in self.rewrites else df

    def _scratch(self, mask: int) -> DataFrame:
        """All edges of the pattern, joined in `_order`."""
        df = None
        for i in self._order(mask):
            df = self.step(df, i)
        return df

    def _order(self, mask: int) -> list[int]:
        """Edges of the pattern, small labels first, each connected with what is there; leaves last."""
        rest = [i for i in range(len(self.intent.edges)) if mask >> i & 1]
        size = lambda i: (self.existential(i) is not None, self.graph.counts().get(self.intent.edges[i].prop, 0), i)
        order, bound = [], set()
        while rest:
            near = [i for i in rest if not order or {self.intent.edges[i].subj, self.intent.edges[i].obj} & bound]
            i = min(near, key=size)
            rest.remove(i)
            order.append(i)
            bound |= {self.intent.edges[i].subj, self.intent.edges[i].obj}
        return order

    def evaluate(self, mask: int) -> int:
        """Stores the pattern's rows; returns how many there are. Where they would be more than MOST_ROWS, by an estimate,
        only its answers are stored, and patterns above it are not joined from it."""
        if self.expected(mask) > MOST_ROWS:
            df, rows = materialized(self.bindings(mask), f"mask{mask}", self.materialize)
            self.costs.append((mask, 0, sum(self.graph.counts().get(e.prop, 0) for i, e in enumerate(self.intent.edges) if mask >> i & 1), rows, rows * 8 * len(df.columns)))
            self.alone[mask] = df
            self.stats["patterns"] += 1
            self.stats["rows"] += rows
            return rows
        df, rows = materialized(self.plan(mask), f"mask{mask}", self.materialize)
        self._cost(mask, rows, rows * 8 * len(df.columns))
        self.held[mask] = (df, rows)
        self.stats["patterns"] += 1
        self.stats["rows"] += rows
        return rows

    def expected(self, mask: int) -> int:
        """Rows of the largest join of the pattern's plan, about."""
        if not self.reuse or not self.rewrites:
            return 0
        ends = self.graph.ends([e.prop for e in self.intent.edges])

        def relation(i: int) -> _Part:
            e, n = self.intent.edges[i], self.graph.counts().get(self.intent.edges[i].prop, 0)
            return _Part(None, {v: max(1, min(n, ends[e.prop][end])) for end, v in ((0, e.subj), (1, e.obj))}, n, [i], False)

        best, within = self.probe(mask), [relation(i) for i in range(len(self.intent.edges)) if mask >> i & 1]
        if best is not None:
            rest = [i for i in range(len(self.intent.edges)) if (mask & ~best) >> i & 1]
            at = _Part(None, {int(c[1:]): max(1, min([self.held[best][1], *(p.ends[int(c[1:])] for p in within if int(c[1:]) in p.ends)])) for c in self.held[best][0].columns}, self.held[best][1], [], False)
        else:
            order = self._order(mask)
            at, rest = relation(order[0]), order[1:]
        most = at.rows
        for i in rest:
            p = relation(i)
            if self.existential(i) is None:
                at = _Part(None, {v: min(x.get(v, 1 << 60) for x in (at.ends, p.ends)) for v in {**at.ends, **p.ends}}, at.joined(p), [], False)
                most = max(most, at.rows)
        return most

    def _cost(self, mask: int, rows: int, size: int) -> None:
        probe = self.probe(mask)
        built = [e.prop for i, e in enumerate(self.intent.edges) if (mask & ~(probe or 0)) >> i & 1]
        self.costs.append((mask, self.held[probe][1] if probe is not None else 0, sum(self.graph.counts().get(p, 0) for p in built), rows, size))

    def answers(self, mask: int) -> DataFrame:
        """Distinct bindings of the answer variables, as a0, a1, ..."""
        if mask in self.alone or mask not in self.held:
            return self.alone[mask].withColumnsRenamed({column(v): f"a{v}" for v in range(self.intent.arity)}) if mask in self.alone else self.bindings(mask).withColumnsRenamed({column(v): f"a{v}" for v in range(self.intent.arity)})
        return self.held[mask][0].select(*[F.col(column(v)).alias(f"a{v}") for v in range(self.intent.arity)]).distinct()

    def loose(self, edges: list[int]) -> list[tuple[int, int]]:
        """(edge, anchor) of the edges that only test that their anchor has such an edge: the other end is no answer, in
        no other edge, and need not differ from any variable. Another edge has the anchor."""
        ends = [v for i in edges for v in {self.intent.edges[i].subj, self.intent.edges[i].obj}]
        clash = lambda v, at, prop: self.injective and any(w != v and self.kind(w) == self.kind(v) and not apart(w, at, prop) for w in set(ends))

        def apart(w: int, at: int, prop: str) -> bool:
            """Subjects of one keyed label have different objects, if these are two variables of one kind, so they differ."""
            return prop in self.graph.keyed and any(e.prop == prop and e.subj == w and e.obj != at and self.kind(e.obj) == self.kind(at) for e in map(self.intent.edges.__getitem__, edges))

        found = []
        for i in edges:
            e = self.intent.edges[i]
            for leaf, anchor in ((e.subj, e.obj), (e.obj, e.subj)):
                if leaf != anchor and leaf >= self.intent.arity and ends.count(leaf) == 1 and ends.count(anchor) > 1 and leaf not in self.pin and not clash(leaf, anchor, e.prop if leaf == e.subj else ""):
                    found.append((i, anchor))
        return found

    def core(self, mask: int) -> tuple[int, dict[int, int]]:
        """The pattern without its tests at answer variables, and their anchors by edge."""
        tests = {}
        while at := next(((i, a) for i, a in self.loose([i for i in range(len(self.intent.edges)) if mask >> i & 1]) if a < self.intent.arity), None):
            tests[at[0]] = at[1]
            mask &= ~(1 << at[0])
        return mask, tests

    def bindings(self, mask: int, marks: dict[int, int] | None = None) -> DataFrame:
        """Distinct answer variables of the pattern, from edges alone.

        Loose edges become existence tests; of the rest, the two relations whose join is smallest by the counts of labels
        and of their ends are joined next, and what no later step needs is dropped at once, so that a hub's crowd is not
        multiplied with another's. marks: edges outside the pattern by anchor; boolean m<i> says whether the row has one."""
        left = self._relations(mask, marks)
        while len(left) > 1:
            left = self._nearer(left)
        return self._dropped(left[0], set()).df

    def halves(self, mask: int, marks: dict[int, int] | None = None) -> tuple[_Part, _Part] | None:
        """The last two relations of `bindings`, the larger one first, if each row of their join is an answer of its own and
        the smaller one adds one answer variable; else none."""
        left = self._relations(mask, marks)
        while len(left) > 2:
            left = self._nearer(left)
        if len(left) < 2:
            return None
        large, small = sorted(left, key=lambda p: -p.rows)
        known = self._determined({v for p in left for v in p.ends if v < self.intent.arity}, large.edges + small.edges)
        added = [v for v in small.ends if v < self.intent.arity and v not in large.ends]
        return (large, small) if known >= {*large.ends, *small.ends} and len(added) == 1 and any(v < self.intent.arity for v in large.ends) else None

    def _relations(self, mask: int, marks: dict[int, int] | None) -> list[_Part]:
        """The pattern's edges as relations, loose ones as tests of others."""
        rest, parts = [i for i in range(len(self.intent.edges)) if mask >> i & 1], {}
        ends = self.graph.ends([self.intent.edges[i].prop for i in [*rest, *(marks or {})]])
        for i in rest:
            e, n = self.intent.edges[i], self.graph.counts().get(self.intent.edges[i].prop, 0)
            parts[i] = _Part(self._differ(self._edge(i), [e.subj, e.obj]), {v: max(1, min(n, ends[e.prop][end])) for end, v in ((0, e.subj), (1, e.obj))}, n, [i], n * 16 <= BROADCAST_BYTES)
        while tests := self.loose(rest):
            i, anchor = tests[0]
            rest.remove(i)
            tested, at = parts.pop(i), min((p for p in parts.values() if anchor in p.ends), key=lambda p: p.rows)
            at.df = at.df.join(_hinted(tested, column(anchor)), column(anchor), "left_semi")
        for i, anchor in (marks or {}).items():
            prop, at = self.intent.edges[i].prop, min((p for p in parts.values() if anchor in p.ends), key=lambda p: p.rows)
            has = _Part(self._edge(i), {}, 0, [i], self.graph.counts().get(prop, 0) * 16 <= BROADCAST_BYTES)
            at.df = at.df.join(_hinted(has, column(anchor)).withColumn(f"m{i}", F.lit(True)), column(anchor), "left").withColumn(f"m{i}", F.coalesce(f"m{i}", F.lit(False)))
        return list(parts.values())

    def _nearer(self, left: list[_Part]) -> list[_Part]:
        """The relations with those two joined whose join is smallest."""
        a, b = min(((a, b) for n, a in enumerate(left) for b in left[n + 1 :] if set(a.ends) & set(b.ends)), key=lambda ab: ab[0].joined(ab[1]))
        left = [p for p in left if p is not a and p is not b]
        return [*left, self._merged(a, b, {v for p in left for v in p.ends})]

    def _determined(self, known: set[int], edges: list[int]) -> set[int]:
        """The variables whose values follow from those of the known ones, by keyed labels."""
        known, fixed = set(known), -1
        while len(known) > fixed:
            fixed = len(known)
            known |= {e.obj for i in edges if (e := self.intent.edges[i]).prop in self.graph.keyed and e.subj in known}
        return known

    def _merged(self, a: _Part, b: _Part, later: set[int]) -> _Part:
        small, large = (a, b) if a.rows <= b.rows else (b, a)
        df = large.df.join(F.broadcast(small.df) if small.broadcast else small.df, [column(v) for v in a.ends if v in b.ends])
        out = _Part(self._differ(df, [v for v in b.ends if v not in a.ends]), {v: min(x.get(v, 1 << 60) for x in (a.ends, b.ends)) for v in {**a.ends, **b.ends}}, a.joined(b), a.edges + b.edges, False)
        return self._dropped(out, later)

    def _dropped(self, part: _Part, later: set[int]) -> _Part:
        """Without variables that neither the answer nor a later step needs; distinct, if rows can repeat then."""
        same = lambda v: self.injective and any(w not in part.ends and self.kind(w) == self.kind(v) for w in later)
        kept = [v for v in sorted(part.ends) if v < self.intent.arity or v in later or same(v)]
        few = [v for v in kept if v >= self.intent.arity and v not in later and v not in self.pin]
        if len(kept) == len(part.ends) and not few:
            return part
        known = self._determined(set(kept), part.edges)
        df = part.df.select(*map(column, kept), *[c for c in part.df.columns if c.startswith("m")])
        rows = min(part.rows, prod(part.ends[v] for v in kept))
        df = df if known >= set(part.ends) else df.distinct()
        for v in few:  # needed only to differ from t variables: t + 1 of its values with the rest of a row are enough
            most = 1 + sum(w not in part.ends and self.kind(w) == self.kind(v) for w in later)
            rest = [column(w) for w in kept if w != v]
            df = df.withColumn("nth", F.row_number().over(Window.partitionBy(*rest).orderBy(column(v)))).where(F.col("nth") <= most).drop("nth")
            rows = min(rows, most * prod(part.ends[w] for w in kept if w != v))
        return _Part(df, {v: min(part.ends[v], rows) for v in kept}, rows, part.edges, False)

    def forget(self, mask: int) -> None:
        """Deletes what was stored for the pattern."""
        if mask in self.alone:
            held = (self.alone.pop(mask), 0)
        else:
            held = self.held.pop(mask, None)
        if held is not None:
            held[0].unpersist() if self.materialize == "persist" else dropped(held[0]) if self.materialize == "parquet" else None

    def close(self) -> None:
        for mask in [*self.held, *self.alone]:
            self.forget(mask)
