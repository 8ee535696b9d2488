"""The relaxation lattice of an intent graph, and upper bounds over it. Patterns are bitmasks of intent edges."""

from __future__ import annotations

import heapq
from functools import cache

from pyspark.sql import DataFrame, SparkSession

from tuplescout.plans.intent import IntentGraph


class RelaxationLattice:
    """Connected sub-graphs of the intent that hold all example entities.

    canonical: of interchangeable pendant leaves (one anchor, label and direction) a pattern uses the heaviest ones; the
    others would have the same answers and no higher score, so r twins cost r + 1 patterns and not 2 ** r."""

    def __init__(self, intent: IntentGraph, canonical: bool = False):
        self.intent, self.m = intent, len(intent.edges)
        self.twins = self._twins() if canonical else []
        self.valid = cache(self._valid)
        self.score = cache(intent.score)

    def _twins(self) -> list[list[int]]:
        ends = [v for e in self.intent.edges for v in (e.subj, e.obj)]
        groups: dict[tuple, list[int]] = {}
        for i, e in enumerate(self.intent.edges):  # heaviest first, as the intent's edges are
            for leaf, anchor, side in ((e.subj, e.obj, 0), (e.obj, e.subj, 1)):
                if ends.count(leaf) == 1 and leaf >= self.intent.arity:
                    groups.setdefault((anchor, e.prop, side), []).append(i)
        return [g for g in groups.values() if len(g) > 1]

    def _valid(self, mask: int) -> bool:
        if any(mask >> b & 1 and not mask >> a & 1 for g in self.twins for a, b in zip(g, g[1:])):
            return False
        edges = [e for i, e in enumerate(self.intent.edges) if mask >> i & 1]
        if not edges:
            return False
        reached, rest = {edges[0].subj, edges[0].obj}, edges[1:]
        while True:
            more = [e for e in rest if e.subj in reached or e.obj in reached]
            if not more:
                break
            reached |= {n for e in more for n in (e.subj, e.obj)}
            rest = [e for e in rest if e not in more]
        return not rest and all(v in reached for v in range(self.intent.arity))

    def subs(self, mask: int) -> list[int]:
        """Patterns with one edge less."""
        return [s for i in range(self.m) if mask >> i & 1 and self.valid(s := mask & ~(1 << i))]

    def supers(self, mask: int) -> list[int]:
        """Patterns with one edge more."""
        return [s for i in range(self.m) if not mask >> i & 1 and self.valid(s := mask | 1 << i)]

    def cores(self) -> list[int]:
        """The bottoms: patterns without a sub-pattern, grown edge by edge from each edge at the first entity."""
        found: set[int] = set()
        seen: set[int] = set()
        heap = [(1, 1 << i) for i, e in enumerate(self.intent.edges) if 0 in (e.subj, e.obj)]
        while heap:
            size, mask = heapq.heappop(heap)
            if mask in seen or any(mask & c == c for c in found):
                continue
            seen.add(mask)
            if self.valid(mask):
                small = self._minimal(mask)
                found.add(small)
                continue
            nodes = {n for i, e in enumerate(self.intent.edges) if mask >> i & 1 for n in (e.subj, e.obj)}
            for i, e in enumerate(self.intent.edges):
                if not mask >> i & 1 and (e.subj in nodes or e.obj in nodes):
                    heapq.heappush(heap, (size + 1, mask | 1 << i))
        return sorted(c for c in found if not any(o != c and o & c == o for o in found))

    def _minimal(self, mask: int) -> int:
        while s := self.subs(mask):
            mask = s[0]
        return mask

    def patterns(self) -> list[int]:
        """All patterns, upwards from the cores; for small lattices and for the exhaustive baselines."""
        seen, todo = set(), self.cores()
        while todo:
            mask = todo.pop()
            if mask not in seen:
                seen.add(mask)
                todo += self.supers(mask)
        return sorted(seen, key=lambda x: (x.bit_count(), x))

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(x, x.bit_count(), float(self.score(x))) for x in self.patterns()], "mask long, size int, score double")


class Bounds:
    """bound(mask): the largest score of a pattern above or at mask that is not pruned and not evaluated yet.

    Found by best-first search downwards from the whole intent: the heaviest candidate that holds mask is popped; if it
    is pruned it loses an edge of the empty pattern it holds, if it is evaluated or no pattern it loses any edge. With
    literal=True evaluated patterns count too."""

    def __init__(self, lattice: RelaxationLattice, literal: bool = False):
        self.lattice, self.literal = lattice, literal
        self.empty: list[int] = []
        self.evaluated: set[int] = set()
        self._memo: dict[int, tuple[float, int]] = {}

    def prune(self, mask: int) -> None:
        """mask has no answers, so neither has anything above it."""
        self.empty = [e for e in self.empty if mask & e != mask] + [mask]
        self._memo = {k: v for k, v in self._memo.items() if v[1] & mask != mask}

    def done(self, mask: int) -> None:
        self.evaluated.add(mask)
        if not self.literal:
            self._memo = {k: v for k, v in self._memo.items() if v[1] != mask}

    def pruned(self, mask: int) -> bool:
        return any(mask & e == e for e in self.empty)

    def best(self, mask: int) -> tuple[float, int]:
        """Bound and the pattern that sets it; (-1, 0) if nothing is left."""
        if mask not in self._memo:
            self._memo[mask] = self._search(mask)
        return self._memo[mask]

    def bound(self, mask: int) -> float:
        return self.best(mask)[0]

    def _search(self, mask: int) -> tuple[float, int]:
        full = self.lattice.intent.full
        heap, seen = [(-self.lattice.score(full), full)], {full}
        while heap:
            minus, top = heapq.heappop(heap)
            hit = next((e for e in self.empty if top & e == e), None)
            if hit is None and self.lattice.valid(top) and (self.literal or top not in self.evaluated):
                return -minus, top
            loose = (hit if hit is not None else top) & ~mask
            while loose:
                bit = loose & -loose
                loose ^= bit
                if (less := top & ~bit) not in seen:
                    seen.add(less)
                    heapq.heappush(heap, (-self.lattice.score(less), less))
        return -1.0, 0
