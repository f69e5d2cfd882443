"""Preliminary evidence: random pairs, then pairs sought where an attribute and a strategy still yield news.

Rows have random ids, so a bounded prefix of ids is a random sample of rows and runs of ids are random shards. Each shard
goes through the whole procedure in one task: sampling needs one job and no driver loop, and any sample is good enough,
since completion finds what it missed.
"""

from __future__ import annotations

import heapq
import time
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from dcmine.functions.model import PredicateSpace
from dcmine.operators.encode import Encoded
from dcmine.operators.evidence import EvidenceSet, Key, arrays, distinct_keys, pair_keys

STRATEGIES = ("within", "other", "back", "forth")


@dataclass
class Focus:
    """An attribute and a strategy, with what its last run brought per evaluated pair."""

    attribute: str
    strategy: str
    efficiency: float = 1.0
    runs: int = 0


@dataclass
class ShardSampler:
    """The sampling procedure over the rows of one shard (numpy columns by attribute)."""

    space: PredicateSpace
    columns: dict[str, np.ndarray]
    n: int
    seed: tuple[int, ...] = (0,)
    found: dict[Key, int] = field(default_factory=dict)
    evaluations: int = 0
    runs: int = 0
    trace: list[tuple[str, int, int]] = field(default_factory=list)

    def __post_init__(self) -> None:
        self.draw = np.random.default_rng(self.seed)
        self.index: dict[str, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = {}

    def _take(self, i: np.ndarray, j: np.ndarray, counted: bool) -> float:
        """Evaluates the pairs; returns new keys per pair."""
        if not len(i):
            return 0.0
        keys, counts = distinct_keys(pair_keys(self.space, self.columns, self.columns, i, j))
        new = 0
        for k, c in zip(keys, counts):
            if k not in self.found:
                new += 1
                self.found[k] = 0
            if counted:
                self.found[k] += int(c)
        self.evaluations += len(i)
        self.trace.append(("random" if counted else "focused", self.evaluations, len(self.found)))
        return new / len(i)

    def random(self, k: int, method: str = "ring") -> None:
        """ring: each row with the k rows after it in a random order. partner: k times each row with another row drawn for it."""
        i = np.arange(self.n)
        order = self.draw.permutation(self.n)
        for step in range(1, min(k, self.n - 1) + 1):
            if method == "partner":
                self._take(i, (i + 1 + self.draw.integers(0, self.n - 1, self.n)) % self.n, True)
            else:
                self._take(order, order[(i + step) % self.n], True)

    def foci(self) -> list[Focus]:
        """Same-cluster and other-cluster strategies for each compared attribute; preceding and following ones if it's ordered."""
        out = []
        for g in self.space.groups:
            if not g.single and g.left == g.right:
                out += [Focus(g.left, s) for s in STRATEGIES[: 4 if g.ordered else 2]]
        return out

    def positions(self, attribute: str) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Row at each position of the attribute's order; position, cluster start and cluster size of each row."""
        if attribute not in self.index:
            values = self.columns[attribute]
            order = np.argsort(values, kind="stable")
            _, first, place, size = np.unique(values, return_index=True, return_inverse=True, return_counts=True)
            starts = np.cumsum(size) - size
            pos = np.empty(self.n, np.int64)
            pos[order] = np.arange(self.n)
            self.index[attribute] = (order, pos, starts[place], size[place])
        return self.index[attribute]

    def partners(self, attribute: str, strategy: str) -> tuple[np.ndarray, np.ndarray]:
        """Rows that have a partner, and one drawn for each."""
        order, pos, start, size = self.positions(attribute)
        u, n = self.draw.random(self.n), self.n
        if strategy == "within":
            able, at = size > 1, start + (pos - start + 1 + (u * (size - 1)).astype(np.int64)) % np.maximum(size, 1)
        elif strategy == "other":
            able, at = size < n, (start + size + (u * (n - size)).astype(np.int64)) % n
        elif strategy == "back":
            able, at = start > 0, (u * start).astype(np.int64)
        else:
            able, at = start + size < n, start + size + (u * (n - start - size)).astype(np.int64)
        rows = np.flatnonzero(able)
        return rows, order[at[rows]]

    def focused(self, threshold: float, max_runs: int | None = None, max_seconds: float | None = None) -> None:
        """Every focus once, then always the most efficient one until all have fallen under the threshold."""
        end = None if max_seconds is None else time.monotonic() + max_seconds
        heap = [(-f.efficiency, i, f) for i, f in enumerate(self.foci())]
        heapq.heapify(heap)
        while heap and (max_runs is None or self.runs < max_runs) and (end is None or time.monotonic() < end):
            _, i, f = heapq.heappop(heap)
            f.efficiency = self._take(*self.partners(f.attribute, f.strategy), False)
            f.runs += 1
            self.runs += 1
            if f.efficiency >= threshold:
                heapq.heappush(heap, (-f.efficiency, i, f))


@dataclass
class Sampled:
    evidence: EvidenceSet
    evaluations: int
    runs: int
    random_seconds: float
    focused_seconds: float


def sample_evidence(
    enc: Encoded, k: int = 20, threshold: float = 0.005, max_runs: int | None = None, max_seconds: float | None = None, seed: int = 0, focused: bool = True, sample_rows: int = 2_000_000, shard_rows: int = 100_000, method: str = "ring"
) -> Sampled:
    """Random and focused sampling of at most sample_rows rows (by id), shard by shard."""
    space, columns = enc.space, enc.columns
    words = [f"w{i}" for i in range(len(space.words))]
    shards = max(1, -(-min(enc.n, sample_rows) // shard_rows))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("rid")
        s = ShardSampler(space, arrays(rows, columns)[0], len(rows), (seed, int(rows["rid"].iloc[0])))
        began = time.monotonic()
        if len(rows) > 1:
            s.random(k, method)
        middle = time.monotonic()
        if focused and len(rows) > 1:
            s.focused(threshold, max_runs, max_seconds)
        out = pd.DataFrame(list(s.found), columns=words, dtype=np.int64)
        out["drawn"] = list(s.found.values())
        for name, value in (("evaluations", s.evaluations), ("runs", s.runs), ("random_s", middle - began), ("focused_s", time.monotonic() - middle)):
            out[name] = [value] + [0] * (len(out) - 1) if len(out) else []
        return out.astype({"drawn": np.int64, "evaluations": np.int64, "runs": np.int64, "random_s": float, "focused_s": float})

    schema = ", ".join(f"{w} bigint" for w in words) + ", drawn bigint, evaluations bigint, runs bigint, random_s double, focused_s double"
    chosen = enc.rows.where(F.col("rid") < sample_rows).withColumn("shard", F.floor(F.col("rid") / shard_rows))
    found = chosen.repartition(shards, "shard").groupBy("shard").applyInPandas(lambda rows: run(rows.drop(columns="shard")), schema)
    totals = found.groupBy(*words).agg(*(F.sum(c).alias(c) for c in ("drawn", "evaluations", "runs")), F.max("random_s").alias("random_s"), F.max("focused_s").alias("focused_s")).collect()
    n = len(words)
    evidence = EvidenceSet(space, {tuple(r[:n]): r["drawn"] for r in totals})
    total = lambda c: sum(r[c] for r in totals)
    return Sampled(evidence, total("evaluations"), total("runs"), max((r["random_s"] for r in totals), default=0.0), max((r["focused_s"] for r in totals), default=0.0))


def predicate_selectivity(evidence: EvidenceSet) -> list[float]:
    """Share of drawn pairs that satisfy each predicate; with nothing drawn, of the distinct evidence."""
    weighted = [(m, n) for m, n in evidence.weighted() if n] or [(m, 1) for m, _ in evidence.weighted()]
    total = sum(n for _, n in weighted)
    return [sum(n for m, n in weighted if m >> i & 1) / total if total else 1.0 for i in range(len(evidence.space.predicates))]


def pair_selectivity(evidence: EvidenceSet, pairs: list[tuple[int, int]]) -> dict[tuple[int, int], float]:
    weighted = [(m, n) for m, n in evidence.weighted() if n] or [(m, 1) for m, _ in evidence.weighted()]
    total = sum(n for _, n in weighted)
    return {(i, j): sum(n for m, n in weighted if m >> i & 1 and m >> j & 1) / total if total else 1.0 for i, j in pairs}
