"""From evidence to constraints: all minimal satisfiable predicate sets that no evidence contains.

`invert_incremental` goes through the evidence and repairs the constraints that it breaks; `invert_branching` walks minimal
hitting sets depth first and keeps no results to compare with, so that branches can run as Spark tasks (`invert_parallel`).
`cover_search` is the baseline: a set cover search over the evidence with a minimality check at each leaf.
"""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import SparkSession

from dcmine.functions.logic import closed, facts, oriented, satisfiable
from dcmine.functions.model import PredicateSpace, bits
from dcmine.sources.shared import by_value


def maximal_evidence(masks: Iterable[int], space: PredicateSpace) -> list[int]:
    """Evidence that no other contains; all of it if every predicate's negation is in the space."""
    distinct = sorted(set(masks), key=lambda m: (-m.bit_count(), m))
    if space.is_complement_closed:
        return distinct
    kept: list[int] = []
    for m in distinct:
        if not any(m & ~k == 0 for k in kept):
            kept.append(m)
    return kept


def is_valid(dc: int, evidence: Iterable[int]) -> bool:
    """A constraint holds if no evidence contains its predicates."""
    return all(dc & ~e for e in evidence)


def invert_incremental(evidence: Iterable[int], space: PredicateSpace, start: Iterable[int] | None = None, counters: dict | None = None) -> list[int]:
    """start: unminimised constraints of earlier evidence to go on from."""
    found = set(start) if start is not None else {1 << i for i in range(len(space.predicates)) if satisfiable(space, 1 << i)}
    holding: list[set[int]] = [set() for _ in space.predicates]
    for dc in found:
        for i in bits(dc):
            holding[i].add(dc)
    tests = 0
    for e in maximal_evidence(evidence, space):
        broken = [dc for dc in found if dc & ~e == 0]
        for dc in broken:
            found.discard(dc)
            for i in bits(dc):
                holding[i].discard(dc)
        for dc in sorted(broken, key=int.bit_count):
            for i in bits(space.full & ~e):
                new = dc | 1 << i
                # What is left are constraints that e doesn't break; one inside `new` must hold predicate i.
                tests += len(holding[i])
                if any(k & ~new == 0 for k in holding[i]) or not satisfiable(space, new):
                    continue
                found.add(new)
                for j in bits(new):
                    holding[j].add(new)
    if counters is not None:
        counters["subset_tests"] = counters.get("subset_tests", 0) + tests
    return sorted(found, key=lambda m: (m.bit_count(), m))


class _Branches:
    """Minimal hitting sets of the complements of the evidence. Sets of evidence are integers with a bit for each."""

    def __init__(self, evidence: list[int], space: PredicateSpace, most: int | None) -> None:
        self.space, self.most = space, most
        self.misses = [space.full & ~e for e in evidence]
        self.hits = [sum(1 << k for k, m in enumerate(self.misses) if m >> i & 1) for i in range(len(space.predicates))]
        self.everything = (1 << len(evidence)) - 1
        self.outcomes = (1 << 3 * len(space.groups)) - 1

    def walk(self, chosen: tuple[int, ...], critical: tuple[int, ...], open_: int, uncovered: int, outcomes: int, stop: int | None = None):
        """Yields (mask, None) for results and, with stop, (None, branch) for branches of that depth."""
        if not uncovered:
            if chosen:
                yield sum(1 << i for i in chosen), None
            return
        if stop is not None and len(chosen) >= stop:
            yield None, (chosen, critical, open_, uncovered, outcomes)
            return
        if self.most is not None and len(chosen) >= self.most:
            return
        best, least = 0, 1 << 30
        for looked, k in enumerate(bits(uncovered)):
            n = (self.misses[k] & open_).bit_count()
            if n < least:
                best, least = k, n
                if n <= 1:
                    break
            if looked > 40:
                break
        if not least:
            return
        if self.most is not None and len(chosen) + 1 == self.most:
            yield from self._last(chosen, critical, open_, uncovered, outcomes)
            return
        branch = self.misses[best] & open_
        open_ &= ~branch
        for i in bits(branch):
            after = outcomes & self.space.allowed[i]
            if after >> 3 * self.space.predicates[i].group & 7:
                hit = self.hits[i]
                left = tuple(c & ~hit for c in critical)
                if all(left):
                    now = (*chosen, i)
                    if not self.space.shares_operands or closed(facts(self.space, sum(1 << x for x in now)))[1]:
                        yield from self.walk(now, (*left, uncovered & hit), open_, uncovered & ~hit, after, stop)
            open_ |= 1 << i

    def _last(self, chosen, critical, open_, uncovered, outcomes):
        """One predicate is left to choose: it must hit all that is open."""
        able = open_
        for k in bits(uncovered):
            able &= self.misses[k]
            if not able:
                return
        for i in bits(able):
            if (outcomes & self.space.allowed[i]) >> 3 * self.space.predicates[i].group & 7 and all(c & ~self.hits[i] for c in critical):
                mask = sum(1 << x for x in (*chosen, i))
                if not self.space.shares_operands or closed(facts(self.space, mask))[1]:
                    yield mask, None


def _trivial_case(evidence: list[int], space: PredicateSpace) -> list[int] | None:
    """Without any pair of rows every satisfiable single predicate is a constraint."""
    if evidence:
        return None
    return [1 << i for i in range(len(space.predicates)) if satisfiable(space, 1 << i)]


def invert_branching(evidence: Iterable[int], space: PredicateSpace, max_dc_size: int | None = None) -> list[int]:
    """max_dc_size: only constraints of so many predicates, all of them."""
    own = maximal_evidence(evidence, space)
    if (alone := _trivial_case(own, space)) is not None:
        return alone
    b = _Branches(own, space, max_dc_size)
    return sorted((m for m, _ in b.walk((), (), space.full, b.everything, b.outcomes)), key=lambda m: (m.bit_count(), m))


def invert_parallel(spark: SparkSession, evidence: Iterable[int], space: PredicateSpace, max_dc_size: int | None = None, tasks: int | None = None) -> list[int]:
    """The first levels on the driver, each branch below as a row of a Spark job; nothing is compared across tasks."""
    own = maximal_evidence(evidence, space)
    if (alone := _trivial_case(own, space)) is not None:
        return alone
    wanted = 4 * (tasks or spark.sparkContext.defaultParallelism)
    results, branches = [], []
    for depth in range(1, 5):
        b = _Branches(own, space, max_dc_size)
        results, branches = [], []
        for mask, branch in b.walk((), (), space.full, b.everything, b.outcomes, stop=depth):
            if branch is None:
                results.append(mask)
            else:
                branches.append(branch)
        if len(branches) >= wanted or not branches:
            break
    if branches:
        load = by_value(spark, (own, space, max_dc_size, branches))

        def run(parts):
            import pandas as pd

            evidence_, space_, most, todo = load()
            inner = _Branches(evidence_, space_, most)
            for part in parts:
                yield pd.DataFrame({"mask": [format(m, "x") for k in part["id"] for m, _ in inner.walk(*todo[k])]}, dtype=object)

        n = min(len(branches), 4 * wanted)
        rows = spark.range(len(branches)).repartition(n).mapInPandas(run, "mask string").collect()
        results += [int(r["mask"], 16) for r in rows]
    return sorted(results, key=lambda m: (m.bit_count(), m))


class _CoverSearch:
    """Nodes are (chosen predicates, open evidence, candidates); covers found below a node don't depend on other nodes."""

    def __init__(self, own: list[int], space: PredicateSpace, transitivity_pruning: bool, max_seconds: float | None = None) -> None:
        self.space, self.pruning, self.visited = space, transitivity_pruning, 0
        misses = [space.full & ~e for e in own]
        self.hits = [sum(1 << k for k, m in enumerate(misses) if m >> i & 1) for i in range(len(space.predicates))]
        self.everything = (1 << len(own)) - 1
        self.end = None if max_seconds is None else time.monotonic() + max_seconds

    def root(self) -> tuple[int, int, list[int]]:
        return 0, self.everything, list(range(len(self.space.predicates)))

    def is_minimal(self, chosen: int) -> bool:
        for i in bits(chosen):
            rest = 0
            for j in bits(chosen & ~(1 << i)):
                rest |= self.hits[j]
            if rest == self.everything:
                return False
        return True

    def children(self, chosen: int, open_: int, candidates: list[int]):
        ranked = sorted((i for i in candidates if self.hits[i] & open_), key=lambda i: (-(self.hits[i] & open_).bit_count(), i))
        reach = 0
        for i in ranked:
            reach |= self.hits[i]
        if open_ & ~reach:
            return
        known = closed(facts(self.space, chosen))[0] if self.pruning and chosen else frozenset()
        for at, i in enumerate(ranked):
            if known and oriented(facts(self.space, 1 << i)) <= known:
                continue
            if satisfiable(self.space, chosen | 1 << i):
                yield chosen | 1 << i, open_ & ~self.hits[i], ranked[at + 1 :]

    def covers(self, node: tuple[int, int, list[int]]):
        """Minimal covers at and below a node."""
        self.visited += 1
        if self.end is not None and time.monotonic() > self.end:
            raise TimeoutError("the cover search is over its time limit")
        if not node[1]:
            if self.is_minimal(node[0]):
                yield node[0]
            return
        for child in self.children(*node):
            yield from self.covers(child)


def cover_search(evidence: Iterable[int], space: PredicateSpace, transitivity_pruning: bool = False, counters: dict | None = None, max_seconds: float | None = None, spark: SparkSession | None = None, tasks: int | None = None) -> list[int]:
    """Baseline: predicates in order of how much open evidence they cover, deeper while evidence is open; a cover is kept if no
    proper subset covers all. With transitivity pruning a predicate that follows from the chosen ones is skipped: with it no cover
    would be minimal. With a time limit the search ends in a TimeoutError; with `tasks` the nodes of the second level are searched
    as rows of a Spark job."""
    own = maximal_evidence(evidence, space)
    if (alone := _trivial_case(own, space)) is not None:
        return alone
    search = _CoverSearch(own, space, transitivity_pruning, max_seconds)
    if spark is None or not tasks:
        found = set(search.covers(search.root()))
        if counters is not None:
            counters["nodes"] = search.visited
    else:
        found, nodes = set(), []
        for child in search.children(*search.root()):
            if child[1]:
                nodes += search.children(*child)
            elif search.is_minimal(child[0]):
                found.add(child[0])
        load = by_value(spark, (own, space, transitivity_pruning, max_seconds, nodes))

        def run(parts):
            import pandas as pd

            own_, space_, pruning, seconds, todo = load()
            inner = _CoverSearch(own_, space_, pruning, seconds)
            for part in parts:
                masks = [format(m, "x") for k in part["id"] for m in inner.covers(todo[k])]
                yield pd.DataFrame({"mask": masks}, dtype=object)

        if nodes:
            rows = spark.range(len(nodes)).repartition(min(len(nodes), 4 * tasks)).mapInPandas(run, "mask string").collect()
            found |= {int(r["mask"], 16) for r in rows}
    return sorted(found, key=lambda m: (m.bit_count(), m))
