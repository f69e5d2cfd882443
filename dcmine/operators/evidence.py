"""What pairs of rows satisfy: packed keys as Spark expressions and as numpy arrays, evidence sets, the all-pairs evidence."""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from dcmine.functions.model import EQUAL, GREATER, LESS, PredicateSpace
from dcmine.operators.counting import choices, counted_evidence, is_countable
from dcmine.operators.encode import Encoded

Key = tuple[int, ...]


def outcome(a: Column, b: Column, ordered: bool) -> Column:
    """Code columns compared: Spark's own order, where NaN equals itself and is largest."""
    if not ordered:
        return F.when(a == b, F.lit(EQUAL)).otherwise(F.lit(LESS)).cast("bigint")
    return F.when(a < b, F.lit(LESS)).when(a == b, F.lit(EQUAL)).otherwise(F.lit(GREATER)).cast("bigint")


def evidence_key(enc: Encoded, t: str, u: str) -> list[Column]:
    """Packed words of e(t, u) for two aliases of the encoded rows; plain expressions, so they stay in generated code."""
    words = []
    for word in enc.space.words:
        total = F.lit(0).cast("bigint")
        for g, shift in word:
            x = enc.space.groups[g]
            left, right = F.col(f"{t}.{enc.code(x.left)}"), F.col(f"{t if x.single else u}.{enc.code(x.right)}")
            total = total + F.shiftleft(outcome(left, right, x.ordered), shift)
        words.append(total)
    return words


class EvidenceSet:
    """Distinct keys with counters (0 where a pair was sought out rather than drawn)."""

    def __init__(self, space: PredicateSpace, counts: dict[Key, int] | None = None) -> None:
        self.space, self.counts = space, dict(counts or {})

    def __len__(self) -> int:
        return len(self.counts)

    def merge(self, other: EvidenceSet | Iterable[Key]) -> int:
        """Adds the other's keys; returns how many were new."""
        before = len(self.counts)
        for k in other.counts if isinstance(other, EvidenceSet) else other:
            self.counts[k] = self.counts.get(k, 0) + (other.counts[k] if isinstance(other, EvidenceSet) else 0)
        return len(self.counts) - before

    def new_against(self, other: EvidenceSet) -> set[Key]:
        return set(self.counts) - set(other.counts)

    def masks(self) -> list[int]:
        return [self.space.evidence(k) for k in self.counts]

    def weighted(self) -> list[tuple[int, int]]:
        return [(self.space.evidence(k), n) for k, n in self.counts.items()]

    def to_df(self, spark: SparkSession) -> DataFrame:
        """One column per operand pair with its outcome, and pairs."""
        signs = lambda g, o: ("<", "=", ">")[o] if g.ordered else ("!=", "=")[o]
        rows = [[*(signs(g, o) for g, o in zip(self.space.groups, self.space.unpack(k))), n] for k, n in sorted(self.counts.items())]
        return spark.createDataFrame(rows, ", ".join([*(f"`{g.name}` string" for g in self.space.groups), "pairs bigint"]))


def evidence_recall(found: EvidenceSet, full: EvidenceSet) -> float:
    return len(set(found.counts) & set(full.counts)) / len(full) if len(full) else 1.0


def mirror_key(space: PredicateSpace, key: Key) -> Key:
    """Key of e(u, t) where every group compares one attribute with itself."""
    words = []
    for word, places in zip(key, space.words):
        out = 0
        for g, shift in places:
            x = space.groups[g]
            if x.single or x.left != x.right:
                raise ValueError(f"{x.name} has no mirror in its own group")
            o = word >> shift & (3 if x.ordered else 1)
            out |= (GREATER - o if x.ordered else o) << shift
        words.append(out)
    return tuple(words)


def all_pairs_evidence(enc: Encoded, max_pairs: float = 5e8) -> EvidenceSet:
    """Every ordered pair of distinct rows, with counters: ground truth and the baseline's first phase.

    Pairs are made up to max_pairs of them. Above, they are counted without being made, which takes a space whose groups compare
    each attribute with itself and fewer choices of bits than rows; where there is none, it is an error."""
    if enc.n * (enc.n - 1) > max_pairs:
        if is_countable(enc.space):
            sizes = enc.rows.agg(*(F.count_distinct(c).alias(a) for a, c in enc.columns.items())).first().asDict()
            if choices(enc.space, sizes) < enc.n:
                return EvidenceSet(enc.space, counted_evidence(enc))
        raise ValueError(f"{enc.n} rows make {enc.n * (enc.n - 1):.3g} pairs; the guard is {max_pairs:.3g}")
    spark = enc.rows.sparkSession
    cores = spark.sparkContext.defaultParallelism
    t, u = enc.rows.repartition(min(4 * cores, max(1, enc.n // 64)), "rid").alias("t"), enc.rows.alias("u")
    n = len(enc.space.words)
    keys = [k.alias(f"a{i}") for i, k in enumerate(evidence_key(enc, "t", "u"))] + [k.alias(f"b{i}") for i, k in enumerate(evidence_key(enc, "u", "t"))]
    names = [f"{s}{i}" for s in "ab" for i in range(n)]
    pairs = t.join(F.broadcast(u) if enc.n <= 100_000 else u, F.col("t.rid") < F.col("u.rid")).select(*keys).groupBy(*names).count()
    out = EvidenceSet(enc.space)
    for r in pairs.collect():  # distinct keys only
        for k in (tuple(r[:n]), tuple(r[n : 2 * n])):
            out.counts[k] = out.counts.get(k, 0) + r["count"]
    return out


# --- numpy -----------------------------------------------------------------------------------------------------------


def arrays(frame, enc_columns: dict[str, str], others=()) -> list[dict[str, np.ndarray]]:
    """Attribute -> array for frames of encoded rows. Floats with NaN become ranks over all frames, so that NaN compares as in Spark."""
    frames = [frame, *others]
    out = [{a: f[c].to_numpy() for a, c in enc_columns.items()} for f in frames]
    floats = [a for a in enc_columns if any(o[a].dtype.kind == "f" for o in out)]
    if any(np.isnan(o[a].astype(float)).any() for o in out for a in floats):
        _, place = np.unique(np.concatenate([o[a].astype(float) for o in out for a in floats]), return_inverse=True)
        at = 0
        for o in out:
            for a in floats:
                n = len(o[a])
                o[a] = place[at : at + n]
                at += n
    return out


def pair_keys(space: PredicateSpace, t: dict[str, np.ndarray], u: dict[str, np.ndarray], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Packed words, one row for each pair (i[k], j[k]); i and j broadcast against each other and are flattened."""
    shape = np.broadcast_shapes(i.shape, j.shape)
    out = np.zeros((len(space.words), *shape), np.int64)
    for w, word in enumerate(space.words):
        for g, shift in word:
            x = space.groups[g]
            a, b = t[x.left][i], t[x.right][i] if x.single else u[x.right][j]
            o = (a == b).astype(np.int64)
            if x.ordered:
                o += (a > b).astype(np.int64) * 2
            out[w] += o << shift
    return out.reshape(len(space.words), -1).T


def distinct_keys(keys: np.ndarray) -> tuple[list[Key], np.ndarray]:
    if keys.shape[1] == 1:
        got, n = np.unique(keys[:, 0], return_counts=True)
        return [(int(k),) for k in got], n
    got, n = np.unique(keys, axis=0, return_counts=True)
    return [tuple(map(int, k)) for k in got], n
