"""Direct mining for any constraint: minimal patterns first, growth that keeps the constraint."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Mapping
from dataclasses import dataclass
from typing import Protocol

from pyspark.sql import DataFrame

from ..model.graph import LabeledGraph
from ..model.pattern import Pattern, is_long_skinny, pattern_code
from ..operators.grow import MiningResult
from .index import BackboneIndex
from .request import MiningRequest, Support


class PatternConstraint(Protocol):
    """A predicate of patterns; `reducible` and `continuous` are what its author claims."""

    reducible: bool
    continuous: bool

    def holds(self, p: Pattern) -> bool: ...


@dataclass(frozen=True)
class MaxDegree:
    """No vertex has more than `most` edges. Its minimal patterns are single vertices: not reducible."""

    most: int
    reducible = False
    continuous = True

    def holds(self, p: Pattern) -> bool:
        return all(len(a) <= self.most for a in p.adjacency)


@dataclass(frozen=True)
class RegularDegree:
    """All vertices have equally many edges: not continuous, as one edge less breaks it; a single vertex already satisfies it."""

    reducible = False
    continuous = False

    def holds(self, p: Pattern) -> bool:
        return len({len(a) for a in p.adjacency}) == 1


@dataclass(frozen=True)
class LongSkinny:
    """Diameter exactly `length`, all within delta of a canonical diameter. Continuous on trees; cycles break it (see continuity_violations)."""

    length: int
    delta: int | None
    reducible = True
    continuous = False

    def holds(self, p: Pattern) -> bool:
        return is_long_skinny(p, self.length, self.delta)


class And:
    """All of several constraints."""

    def __init__(self, *parts: PatternConstraint):
        self.parts = parts
        self.reducible = any(c.reducible for c in parts)
        self.continuous = all(c.continuous for c in parts)

    def holds(self, p: Pattern) -> bool:
        return all(c.holds(p) for c in self.parts)


def minimal_patterns(constraint: PatternConstraint, universe: Mapping[str, Pattern]) -> dict[str, Pattern]:
    """Patterns of the universe that satisfy the constraint and have no smaller connected sub-pattern (single vertices included) that does."""
    known: dict[str, bool] = {}

    def below(p: Pattern) -> bool:
        for q in p.deletions():
            code = pattern_code(q)
            if code not in known:
                known[code] = constraint.holds(q) or below(q)
            if known[code]:
                return True
        return any(constraint.holds(Pattern((x,), ())) for x in set(p.vlabels))

    return {c: p for c, p in universe.items() if constraint.holds(p) and not below(p)}


def is_reducible(constraint: PatternConstraint, universe: Mapping[str, Pattern], k: int = 1) -> tuple[bool, dict[str, Pattern]]:
    """Whether minimal patterns of at least k edges exist in the universe, and those."""
    found = {c: p for c, p in minimal_patterns(constraint, universe).items() if len(p.edges) >= k}
    return bool(found), found


def continuity_violations(constraint: PatternConstraint, universe: Mapping[str, Pattern]) -> dict[str, Pattern]:
    """Satisfying patterns that are not minimal and have no satisfying pattern with one edge less."""
    good = {c for c, p in universe.items() if constraint.holds(p)}
    least = minimal_patterns(constraint, {c: universe[c] for c in good})
    return {c: universe[c] for c in good if c not in least and not any(constraint.holds(q) for q in universe[c].deletions())}


def shrink_chain(p: Pattern, constraint: PatternConstraint) -> list[Pattern] | None:
    """p and ever smaller satisfying patterns, one edge less each, down to one without a satisfying deletion; None if p itself fails."""
    if not constraint.holds(p):
        return None
    best = [p]
    for q in p.deletions():
        if constraint.holds(q):
            rest = shrink_chain(q, constraint)
            if rest and len(rest) + 1 > len(best):
                best = [p, *rest]
                if not constraint.holds(rest[-1]) or len(rest[-1].edges) == rest[-1].n - 1 == rest[-1].diameter:
                    return best
    return best


def published_growth(length: int, delta: int | None, universe_labels: Iterable = ("a",), most_vertices: int = 6) -> Counter:
    """Which patterns of a small universe the published rules reach from unlabelled backbones, by code; for comparison with the targets."""
    from ..model.pattern import GrowthState, canonical_order, text_code

    labels = list(universe_labels)
    found: Counter = Counter()
    from itertools import product

    for names in product(labels, repeat=length + 1):
        if list(names) > list(names)[::-1]:
            continue
        state = GrowthState.backbone(names)
        front, most = {text_code(state.pattern): state}, delta if delta is not None else length
        every = dict(front)
        for level in range(1, most + 1):
            fresh, todo = {}, dict(every)
            while todo:
                after = {}
                for s in todo.values():
                    for edge, new, t in _extensions(s, level, labels, most_vertices):
                        if t.passes_published(edge, new):
                            t, _ = t.canonical()
                            code = text_code(t.pattern) + str(t.levels)
                            if code not in every and code not in fresh and code not in after:
                                after[code] = t
                fresh |= after
                todo = after
            if not fresh:
                break
            every |= fresh
        for s in every.values():
            found[pattern_code(s.pattern)] += 1
    assert canonical_order
    return found


def _extensions(s, level: int, labels, most_vertices: int):
    p = s.pattern
    for a in range(p.n):
        if s.levels[a] == level - 1 and p.n < most_vertices:
            for x in labels:
                yield (p.n, a), True, s.forward(a, x)
        for b in range(a + 1, p.n):
            if {s.levels[a], s.levels[b]} in ({level - 1, level}, {level}) and all(w != b for w, _ in p.adjacency[a]):
                yield (a, b), False, s.closing(a, b)


class DirectMiner:
    """The general scheme. precompute stores minimal patterns with their embeddings; request grows them.

    A constraint that is not reducible has no minimal patterns to start from and is refused. One that is not
    continuous is only served in the complete mode, which looks beyond patterns that satisfy it. The built-in
    preserving growth is that of LongSkinny, alone or as a part of And, whose other parts filter the result."""

    def __init__(self, constraint: PatternConstraint, path: str):
        if not constraint.reducible:
            raise ValueError("the constraint has no minimal patterns of non-trivial size; use the exhaustive baseline")
        parts = constraint.parts if isinstance(constraint, And) else (constraint,)
        self.skinny = next((c for c in parts if isinstance(c, LongSkinny)), None)
        if self.skinny is None:
            raise ValueError("growth that preserves this constraint is not known; use the exhaustive baseline")
        self.constraint, self.path, self.index = constraint, path, None

    def precompute(self, graph: LabeledGraph, sigma: int, support: Support) -> BackboneIndex:
        self.index = BackboneIndex.build(graph, [self.skinny.length], sigma, support, self.path)
        return self.index

    def request(self, sigma: int | None = None, mode: str = "complete") -> MiningResult:
        index = self.index
        found = index.serve([MiningRequest(length=self.skinny.length, delta=self.skinny.delta, sigma=sigma or index.sigma, support=index.support, mode=mode)])[0]
        if isinstance(self.constraint, And):
            found.patterns = filtered(found.patterns, self.constraint)
        return found


def filtered(patterns: DataFrame, constraint: PatternConstraint) -> DataFrame:
    """Patterns that satisfy a constraint, tested on their codes."""
    import pandas as pd

    from ..operators.grow import parse_code

    def run(batches):
        for batch in batches:
            yield batch[pd.Series([constraint.holds(parse_code(c)) for c in batch["code"]], index=batch.index, dtype=bool)]

    return patterns.mapInPandas(run, patterns.schema)
