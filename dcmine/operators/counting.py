"""The evidence of all row pairs by counting, where every group compares an attribute with itself: no pair is made.

Two different codes of an attribute agree above some bit and part at it, so that the pairs in order fall into one class a bit:
rows that agree on the bits above it, those with a 0 there on the less side. An equality group is taken as either, and its
inequality comes out as a difference. For each choice of a class per attribute, rows are numbered by what they agree on and
by their sides; the attribute with the most codes isn't split but sorted. The work grows with the rows, times the product of
the other attributes' bits, and is dealt to tasks by the choices. Every task holds the codes, four bytes each.
"""

from __future__ import annotations

from collections import Counter
from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from dcmine.functions.model import EQUAL, GREATER, LESS, PredicateSpace
from dcmine.operators.encode import Encoded
from dcmine.sources.shared import by_value

#: Classes of a choice besides a bit: codes are equal, codes are whatever they are.
SAME, ANY = -1, -2


def is_countable(space: PredicateSpace) -> bool:
    return bool(space.groups) and all(g.left == g.right and not g.single for g in space.groups)


def choices(space: PredicateSpace, sizes: dict[str, int]) -> int:
    """Choices of classes over all attributes, given their numbers of codes: passes over the rows."""
    ordered = {g.left for g in space.groups if g.ordered}
    bits = sorted((sizes[a] - 1).bit_length() + 1 for a in ordered)
    return 2 ** len({g.left for g in space.groups} - ordered) * int(np.prod(bits[:-1], dtype=np.int64))


def _dense(a: np.ndarray) -> tuple[np.ndarray, int]:
    """Numbers without gaps for non-negative ones, and how many."""
    if not len(a):
        return a, 0
    most = int(a.max()) + 1
    if most > 8 * len(a):
        values, place = np.unique(a, return_inverse=True)
        return place.reshape(-1), len(values)
    seen = np.zeros(most, bool)
    seen[a] = True
    place = np.cumsum(seen) - 1
    return place[a], int(place[-1]) + 1


class PairCounter:
    """Counts ordered pairs by the equality groups that are asked to be equal (a bit each) and by the ordered ones' outcomes.

    equal, ordered: arrays of ranks from 0; the last ordered one is sorted, the others are split by bits."""

    def __init__(self, equal: list[np.ndarray], ordered: list[np.ndarray]) -> None:
        self.equal, self.ordered = equal, ordered
        self.n = len((equal + ordered)[0])
        self.split = ordered[:-1]
        self.found: Counter = Counter()

    def classes(self) -> list[list[int]]:
        return [[SAME, ANY] for _ in self.equal] + [[SAME, *range((int(x.max()) if self.n else 0).bit_length())] for x in self.split]

    def items(self, least: int) -> list[tuple[int, ...]]:
        """First choices, so many at least if there are."""
        own, taken = self.classes(), 0
        while taken < len(own) and np.prod([len(c) for c in own[:taken]], dtype=np.int64) < least:
            taken += 1
        return list(product(*own[:taken]))

    def count(self, chosen: tuple[int, ...]) -> None:
        """All choices that begin so."""
        self._go(0, chosen, np.arange(self.n), np.zeros(self.n, np.int64), np.zeros(self.n, np.int64), 0, 0, ())

    def _go(self, at: int, chosen: tuple[int, ...], rows, group, side, sides: int, same: int, outcomes: tuple) -> None:
        if not len(rows):
            return
        if at == len(self.equal) + len(self.split):
            return self._leaf(rows, group, side, sides, same, outcomes)
        is_equal = at < len(self.equal)
        code = self.equal[at] if is_equal else self.split[at - len(self.equal)]
        own = [chosen[at]] if at < len(chosen) else self.classes()[at]
        code = code[rows].astype(np.int64)
        for c in own:
            if c == ANY:
                self._go(at + 1, chosen, rows, group, side, sides, same, outcomes)
                continue
            above = code if c == SAME else code >> (c + 1)
            g, n = _dense(group * (int(above.max()) + 1) + above)
            s, k = (side, sides) if c == SAME else (side << 1 | code >> c & 1, sides + 1)
            # Rows that have nobody on the other side are left behind.
            place = g << k | s
            sizes = np.bincount(place, minlength=n << k)
            kept = sizes[place] > 1 if not k else sizes[place ^ ((1 << k) - 1)] > 0
            self._go(at + 1, chosen, rows[kept], g[kept], s[kept], k, same | (1 << at if is_equal else 0), outcomes if is_equal else (*outcomes, None if c != SAME else EQUAL))

    def _leaf(self, rows, group, side, sides: int, same: int, outcomes: tuple) -> None:
        last = self.ordered[-1][rows].astype(np.int64) if self.ordered else np.zeros(len(rows), np.int64)
        top = int(last.max()) + 1
        key, groups = group * top + last, int(group.max()) + 1
        if not sides:
            sizes, alike = np.bincount(group), np.unique(key, return_counts=True)[1]
            every, equal = int((sizes * (sizes - 1)).sum()), int((alike * (alike - 1)).sum())
            return self._add(same, outcomes, 0, 0, (every - equal) // 2, equal, (every - equal) // 2)
        for pattern in range(1 << (sides - 1)):  # the other half are these pairs turned round
            left, right = side == pattern, side == pattern ^ ((1 << sides) - 1)
            a, b = np.sort(key[left]), np.sort(key[right])
            if not len(a) or not len(b):
                continue
            n_a, n_b = (np.bincount(group[x], minlength=groups) for x in (left, right))
            before = int((n_a * (np.cumsum(n_b) - n_b)).sum())
            under, upto = (int(np.searchsorted(b, a, how).sum()) - before for how in ("left", "right"))
            self._add(same, outcomes, pattern, sides, int((n_a * n_b).sum()) - upto, upto - under, under)

    def _add(self, same: int, outcomes: tuple, pattern: int, sides: int, less: int, equal: int, greater: int) -> None:
        """Pairs of rows of a pattern's side with the other side's, by the last attribute, and if there are sides the same turned round."""
        for turned in range(2 if sides else 1):
            bits = iter((pattern >> i & 1) ^ turned for i in range(sides - 1, -1, -1))
            own = tuple(o if o is not None else GREATER if next(bits) else LESS for o in outcomes)
            by_last = (greater, equal, less) if turned else (less, equal, greater)
            for o, n in zip((LESS, EQUAL, GREATER), by_last):
                if n:
                    self.found[same, (*own, o) if self.ordered else own] += n


def exactly(found: Counter, equal: int) -> dict[tuple[int, tuple], int]:
    """From pairs that agree on a set of equality groups at least, those that agree on it and on no more."""
    left = dict(found)
    for i in range(equal):
        for (same, outcomes), n in list(left.items()):
            if same >> i & 1:
                left[same ^ 1 << i, outcomes] = left.get((same ^ 1 << i, outcomes), 0) - n
    return {k: n for k, n in left.items() if n}


def _ranks(a: np.ndarray) -> np.ndarray:
    return np.unique(a, return_inverse=True)[1].reshape(-1).astype(np.int32)  # NaN is last and one value


def _partition(a: np.ndarray) -> np.ndarray:
    """Ranks by first places: equal for columns that group the rows alike."""
    first, place = np.unique(a, return_index=True, return_inverse=True)[1:]
    return _ranks(first[place.reshape(-1)])


def counted_evidence(enc: Encoded) -> dict[tuple[int, ...], int]:
    """Keys of all ordered pairs of distinct rows with their numbers of pairs."""
    space, spark = enc.space, enc.rows.sparkSession
    frame = enc.rows.select(*enc.columns.values()).toPandas()
    names = list(dict.fromkeys(g.left for g in space.groups))
    is_ordered = {a: any(g.ordered for g in space.groups if g.left == a) for a in names}
    equal: list[np.ndarray] = []
    place: dict[str, int] = {}
    for a in names:
        if not is_ordered[a]:
            own = _partition(frame[enc.code(a)].to_numpy())
            place[a] = next((i for i, x in enumerate(equal) if np.array_equal(x, own)), len(equal))
            if place[a] == len(equal):
                equal.append(own)
    ranks = {a: _ranks(frame[enc.code(a)].to_numpy()) for a in names if is_ordered[a]}
    by_size = sorted(ranks, key=lambda a: int(ranks[a].max()))
    place |= {a: i for i, a in enumerate(by_size)}
    counter = PairCounter(equal, [ranks[a] for a in by_size])
    cores = spark.sparkContext.defaultParallelism
    items = counter.items(8 * cores)
    tasks = min(len(items), 2 * cores)
    sent = by_value(spark, (counter, items, tasks))

    def run(parts):
        own, chosen, step = sent()
        own.found = Counter()
        for part in parts:
            for k in part["id"]:
                for item in chosen[int(k) :: step]:
                    own.count(item)
        rows = [(s, "".join(map(str, o)), n) for (s, o), n in own.found.items()]
        yield pd.DataFrame(rows, columns=["same", "outcomes", "pairs"]).astype({"same": np.int64, "outcomes": object, "pairs": np.int64})

    found: Counter = Counter()
    made = spark.range(0, tasks, 1, tasks).mapInPandas(run, "same bigint, outcomes string, pairs bigint").groupBy("same", "outcomes").agg(F.sum("pairs").alias("pairs"))
    for r in made.collect():  # distinct outcomes only
        found[r["same"], tuple(map(int, r["outcomes"]))] = r["pairs"]
    out: dict[tuple[int, ...], int] = {}
    for (same, outcomes), n in exactly(found, len(equal)).items():
        of = lambda g: outcomes[place[g.left]] if is_ordered[g.left] else EQUAL if same >> place[g.left] & 1 else LESS  # noqa: B023, E731
        shown = [of(g) if g.ordered else EQUAL if of(g) == EQUAL else LESS for g in space.groups]
        out[tuple(sum(shown[g] << shift for g, shift in word) for word in space.words)] = n
    return out
