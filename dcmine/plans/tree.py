"""From preliminary constraints to a prefix tree of refiners, and running it over a cluster pair."""

from __future__ import annotations

import random
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np

from dcmine.functions.model import PredicateSpace, bits
from dcmine.operators.evidence import EvidenceSet, Key, distinct_keys, pair_keys
from dcmine.operators.sampling import pair_selectivity, predicate_selectivity
from dcmine.plans.kernels import Pair, Side, refine, useful

#: A step is one predicate bit or a pair of bits.
Step = tuple[int, ...]


@dataclass
class Node:
    step: Step | None = None
    children: dict[Step, Node] = field(default_factory=dict)
    constraints: list[int] = field(default_factory=list)

    def edges(self) -> int:
        return len(self.children) + sum(c.edges() for c in self.children.values())


@dataclass
class Ranking:
    """How refiners are ordered: by frequency over selectivity (ratio), either alone, or at random."""

    kind: str = "ratio"
    seed: int = 0

    def score(self, frequency: int, selectivity: float, step: Step) -> float:
        share = max(selectivity, 1e-9)
        if self.kind == "ratio":
            return frequency / share
        if self.kind == "selectivity":
            return 1 / share
        if self.kind == "frequency":
            return float(frequency)
        if self.kind == "random":
            return random.Random(f"{self.seed}:{step}").random()
        raise ValueError(f"no order of refiners called {self.kind}")


def _inequalities(space: PredicateSpace, dc: int) -> list[int]:
    return [i for i in bits(dc) if space.predicates[i].op in ("<", "<=", ">", ">=") and not space.predicates[i].single]


def pair_inequalities(own: list[int], frequency: Counter, selectivity: dict[tuple[int, int], float]) -> list[tuple[int, int]]:
    """Disjoint pairs of a constraint's inequalities with the largest total frequency per total selectivity; greedy beyond eight."""
    if len(own) < 2:
        return []
    worth = lambda pairs: sum(frequency[p] for p in pairs) / max(1e-9, sum(selectivity.get(p, 1.0) for p in pairs))
    if len(own) > 8:
        left, out = list(own), []
        while len(left) > 1:
            best = max(combinations(left, 2), key=lambda p: worth([p]))
            out.append(best)
            left = [x for x in left if x not in best]
        return out

    def matchings(rest: list[int], spare: int):
        if len(rest) < 2:
            yield []
            return
        first, others = rest[0], rest[1:]
        for x in others:
            for m in matchings([y for y in others if y != x], spare):
                yield [(first, x), *m]
        if spare:
            yield from matchings(others, spare - 1)

    return max(matchings(own, len(own) % 2), key=worth)


def plan_steps(space: PredicateSpace, constraints: list[int], evidence: EvidenceSet, ranking: Ranking, paired: bool = True) -> dict[int, list[Step]]:
    """The ordered steps of each constraint."""
    frequency: Counter = Counter()
    for dc in constraints:
        frequency.update((i,) for i in bits(dc))
        frequency.update(combinations(_inequalities(space, dc), 2))
    single = predicate_selectivity(evidence)
    wanted = sorted(k for k in frequency if len(k) == 2)
    double = pair_selectivity(evidence, wanted) if paired and wanted else {}
    out = {}
    for dc in constraints:
        pairs = pair_inequalities(_inequalities(space, dc), frequency, double) if paired else []
        taken = {i for p in pairs for i in p}
        steps: list[Step] = [(i,) for i in bits(dc) if i not in taken] + list(pairs)
        value = lambda s: ranking.score(frequency[s], single[s[0]] if len(s) == 1 else double.get(s, 1.0), s)
        out[dc] = sorted(steps, key=lambda s: (-value(s), s))
    return out


def build_tree(steps: dict[int, list[Step]]) -> Node:
    root = Node()
    for dc, own in steps.items():
        at = root
        for s in own:
            at = at.children.setdefault(s, Node(s))
        at.constraints.append(dc)
    return root


def kernel_step(space: PredicateSpace, step: Step, merge: bool = True) -> tuple:
    parts = [(p.left, p.op, p.right) for p in (space.predicates[i] for i in step)]
    if len(step) == 2:
        return ("two", *parts, merge)
    return ("filter" if space.predicates[step[0]].single else "one", *parts[0])


@dataclass
class TreeRun:
    """Runs a tree over cluster pairs and gathers the keys of violating pairs, in both directions.

    witnesses: pairs looked at for each leaf, all if None. pipelined: each cluster pair goes on before the next is made; else
    a step's pairs are all made first, which takes more memory and is there to be measured. small_pairs: cluster pairs of at
    most so many row pairs aren't refined further if a subtree of several steps is left; their row pairs are compared at
    once and tested against all its constraints."""

    space: PredicateSpace
    left: Side
    right: Side
    both_ways: bool = True
    witnesses: int | None = None
    merge: bool = True
    pipelined: bool = True
    tile: int = 1 << 20
    small_pairs: int = 1024
    keys: set[Key] = field(default_factory=set)
    counters: Counter = field(default_factory=Counter)
    violated: set[int] = field(default_factory=set)
    subtrees: dict[int, tuple[list[int], int]] = field(default_factory=dict)
    masks: dict[Key, int] = field(default_factory=dict)

    def run(self, root: Node, pair: Pair) -> None:
        if useful(self.left, self.right, *pair):
            self._visit(root, pair, len(pair[0]) + len(pair[1]))

    def _visit(self, node: Node, pair: Pair, live: int) -> None:
        self.counters["peak_live"] = max(self.counters["peak_live"], live)
        for dc in node.constraints:
            self._leaf(dc, pair)
        if len(pair[0]) * len(pair[1]) <= self.small_pairs and self._below(node)[1] >= 3:
            self._compare(self._below(node)[0], pair)
            return
        for step, child in sorted(node.children.items(), key=lambda x: -x[1].edges()):
            self.counters["refinements"] += 1
            made = refine(self.left, self.right, pair, kernel_step(self.space, step, self.merge))
            if not self.pipelined:
                made = list(made)
                live += sum(len(l) + len(r) for l, r in made)
            for l, r in made:
                self.counters["cluster_pairs"] += 1
                self._visit(child, (l, r), live + (len(l) + len(r) if self.pipelined else 0))

    def _below(self, node: Node) -> tuple[list[int], int]:
        """Constraints under a node's children, and the number of edges to them."""
        if id(node) not in self.subtrees:
            own: list[int] = []
            for child in node.children.values():
                each_leaf(child, own.append)
            self.subtrees[id(node)] = (own, node.edges())
        return self.subtrees[id(node)]

    def _compare(self, constraints: list[int], pair: Pair) -> None:
        i, j = (x.ravel() for x in np.meshgrid(*pair, indexing="ij"))
        other = self.left.rid[i] != self.right.rid[j]
        i, j = i[other], j[other]
        self.counters["pairs_evaluated"] += len(i)
        ahead = list(map(tuple, pair_keys(self.space, self.left.columns, self.right.columns, i, j).tolist()))
        bad = set()
        for k in set(ahead):
            if k not in self.masks:
                self.masks[k] = self.space.evidence(k)
            if broken := [dc for dc in constraints if not dc & ~self.masks[k]]:
                bad.add(k)
                self.violated.update(broken)
        if bad:
            self.keys |= bad
            if self.both_ways:
                at = np.array([n for n, k in enumerate(ahead) if k in bad])
                self.keys.update(distinct_keys(pair_keys(self.space, self.right.columns, self.left.columns, j[at], i[at]))[0])

    def _leaf(self, dc: int, pair: Pair) -> None:
        l, r = pair
        if self.witnesses is not None:
            # Distinct places spread over the pair; those of one row with itself don't count.
            l, r = l[: self.witnesses + 1], r[: self.witnesses + 1]
        rows = max(1, self.tile // len(r))
        for s in range(0, len(l), rows):
            i, j = l[s : s + rows, None], r[None, :]
            other = (self.left.rid[i] != self.right.rid[j]).ravel()
            ahead = pair_keys(self.space, self.left.columns, self.right.columns, i, j)[other]
            self.counters["pairs_evaluated"] += len(ahead)
            if not len(ahead):
                continue
            self.violated.add(dc)
            self.keys.update(distinct_keys(ahead)[0])
            if self.both_ways:
                back = pair_keys(self.space, self.right.columns, self.left.columns, r[:, None], l[None, s : s + rows])
                other = (self.right.rid[r[:, None]] != self.left.rid[l[None, s : s + rows]]).ravel()
                self.keys.update(distinct_keys(back[other])[0])


def each_leaf(node: Node, call: Callable[[int], None]) -> None:
    for dc in node.constraints:
        call(dc)
    for c in node.children.values():
        each_leaf(c, call)


def whole(side: Side) -> np.ndarray:
    return np.arange(len(side.rid))
