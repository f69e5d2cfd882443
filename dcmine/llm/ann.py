"""Approximate nearest neighbours by multiprobe p-stable hashing.

A table projects a unit vector onto M Gaussian axes and cuts each projection into intervals; the cells form a bucket key. Each
vector is posted under its key in each of L tables. A query visits its own bucket and the buckets next to it in the order of
estimated success: the probability that a near vector lies over some boundaries falls with the sum of the squared distances to
them, so sets of perturbed coordinates are taken by that sum, `probes` of them in each table. Postings and probes meet by
bucket key: keys are dealt to shards, a bucket of very many vectors to as many as it needs, and a query's vector goes once to
each shard that has some of its buckets. There the visited vectors are ranked by exact cosine in double precision; of each query
a shard returns the k best, which are merged over tables and shards. Nothing is collected, and nothing broadcast but the axes.

Buckets hold more the more vectors there are: `projections` is to grow with the logarithm of their number. With `exact` all vectors
are in one bucket, which each query visits.

Defined results: vectors that are null, zero or hold null or non-finite components take no part; vectors of different lengths
never meet. Ties go to the smaller id. Rows equal in id and vector count once; rows of one id with different vectors are rows of
their own, as queries too, but a query never meets a row with its id. Other columns are ignored; empty tables give no rows.
"""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window, functions as F

from dcmine.llm.common import written


@dataclass(frozen=True)
class Settings:
    """shard_values: components that a shard holds; hot_rows: vectors of a bucket that go to one shard."""

    tables: int = 8
    projections: int = 8
    width: float = 2.0
    probes: int = 200
    exact: bool = False
    shard_values: int = 1 << 22
    hot_rows: int = 8192
    seed: int = 11


def usable(vectors: DataFrame) -> DataFrame:
    bad = F.exists("vector", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return vectors.where(F.col("vec_id").isNotNull() & F.col("vector").isNotNull() & ~bad).where(F.exists("vector", lambda x: x != 0))


def _units(rows: np.ndarray) -> np.ndarray:
    scaled = rows / np.abs(rows).max(1, keepdims=True)
    return scaled / np.sqrt((scaled * scaled).sum(1, keepdims=True))


def perturbations(projections: int, width: float, most: int) -> np.ndarray:
    """Sets of perturbed coordinates (rows of flags over 2 M boundaries, nearest first), least expected sum of squared distances
    first, beginning with none. Boundary j and boundary 2 M - 1 - j are the two of one coordinate and never go together."""
    m = projections
    j = np.arange(1, m + 1)
    low = j * (j + 1) / (4 * (m + 1) * (m + 2))
    far = 1 - j / (m + 1) + low
    expected = np.r_[low, far[::-1]] * width * width
    sets, heap = [()], [(expected[0], (0,))]
    while heap and len(sets) < most:
        cost, own = heapq.heappop(heap)
        if not any(2 * m - 1 - x in own for x in own):
            sets.append(own)
        if (after := own[-1] + 1) < 2 * m:
            heapq.heappush(heap, (cost - expected[own[-1]] + expected[after], (*own[:-1], after)))
            heapq.heappush(heap, (cost + expected[after], (*own, after)))
    flags = np.zeros((len(sets), 2 * m), np.uint64)
    for i, own in enumerate(sets):
        flags[i, list(own)] = 1
    return flags


class Tables:
    """Axes, shifts and key coefficients of all tables for vectors of one length."""

    def __init__(self, length: int, s: Settings) -> None:
        draw = np.random.default_rng((s.seed, length))
        self.s = s
        self.axes = draw.normal(size=(s.tables, length, s.projections))
        self.shift = draw.uniform(0, s.width, (s.tables, s.projections))
        self.coefficient = draw.integers(0, 1 << 63, (s.tables, s.projections), np.uint64) * np.uint64(2) + np.uint64(1)
        self.start = draw.integers(0, 1 << 63, s.tables, np.uint64)

    def _place(self, t: int, units: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = (units @ self.axes[t] + self.shift[t]) / self.s.width
        cell = np.floor(at)
        return (cell.astype(np.int64).view(np.uint64) * self.coefficient[t]).sum(1, dtype=np.uint64) + self.start[t], at - cell

    def keys(self, units: np.ndarray) -> np.ndarray:
        """One key per row and table."""
        return np.stack([self._place(t, units)[0] for t in range(self.s.tables)], 1).view(np.int64)

    def probes(self, units: np.ndarray, sets: np.ndarray) -> np.ndarray:
        """Keys of each row's buckets, those of likeliest success of each table."""
        out, most = [], min(self.s.probes, len(sets))
        for t in range(self.s.tables):
            key, inside = self._place(t, units)
            away = np.c_[inside, 1 - inside] ** 2
            move = np.concatenate([np.uint64(0) - self.coefficient[t], self.coefficient[t]])
            nearest = np.argsort(away, axis=1, kind="stable")
            cost = np.take_along_axis(away, nearest, 1) @ sets.T.astype(float)
            best = np.argpartition(cost, most - 1, axis=1)[:, :most]
            step = move[nearest] @ sets.T
            out.append(key[:, None] + np.take_along_axis(step, best, 1))
        return np.concatenate(out, 1).view(np.int64)


def _with_keys(rows: DataFrame, s: Settings, probing: bool) -> DataFrame:
    """vec_id, vector, keys."""

    def run(parts):
        made, sets = {}, perturbations(s.projections, s.width, 4 * s.probes)
        for part in parts:
            keys: list = [np.zeros(1, np.int64)] * len(part)
            sizes = part["vector"].map(len).to_numpy()
            for d in () if s.exact else np.unique(sizes):
                at = np.flatnonzero(sizes == d)
                if d not in made:
                    made[d] = Tables(int(d), s)
                units = _units(np.stack(part["vector"].iloc[at]).astype(np.float64))
                for i, own in zip(at, made[d].probes(units, sets) if probing else made[d].keys(units)):
                    keys[i] = np.unique(own)
            yield part.assign(keys=pd.Series(keys, index=part.index, dtype=object))

    kind = dict(rows.dtypes)["vector"]
    return rows.mapInPandas(run, f"vec_id bigint, vector {kind}, keys array<bigint>")


def best_of(rows: np.ndarray, units: np.ndarray, norms: np.ndarray, ids: np.ndarray, at: np.ndarray, query: np.ndarray, query_id: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids and cosines of the k nearest of the rows `at`; single precision only chooses what is measured exactly."""
    at = at[ids[at] != query_id]
    if len(at) > k:
        rough = units[at] @ _units(query[None])[0].astype(np.float32)
        at = at[rough >= np.partition(rough, len(at) - k)[len(at) - k] - 1e-5]
    score = (rows[at] * query).sum(1) / (norms[at] * np.sqrt((query * query).sum()))
    order = np.lexsort((ids[at], -score))[:k]
    return ids[at[order]], score[order]


class _Shard:
    """The vectors of a shard by length, each once, and their postings sorted by key."""

    def __init__(self, parts: list[pd.DataFrame]) -> None:
        frame = pd.concat(parts, ignore_index=True)
        self.by_length = {}
        sizes = frame["vector"].map(len).to_numpy()
        for d in np.unique(sizes):
            own = frame.iloc[np.flatnonzero(sizes == d)]
            _, first, row = np.unique(own[["vec_id", "mark"]].to_numpy(np.int64), axis=0, return_index=True, return_inverse=True)
            rows = np.stack(own["vector"].iloc[first]).astype(np.float64)
            keys = own["key"].to_numpy(np.int64)
            order = np.argsort(keys, kind="stable")
            self.by_length[int(d)] = (keys[order], row.ravel()[order], own["vec_id"].to_numpy(np.int64)[first], rows, _units(rows).astype(np.float32), np.sqrt((rows * rows).sum(1)))

    def search(self, query_id: int, query: np.ndarray, keys: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        if len(query) not in self.by_length:
            return np.empty(0, np.int64), np.empty(0)
        known, row, ids, rows, units, norms = self.by_length[len(query)]
        s, e = np.searchsorted(known, keys), np.searchsorted(known, keys, side="right")
        n = e - s
        visited = np.zeros(len(ids), bool)
        visited[row[np.repeat(s - (np.cumsum(n) - n), n) + np.arange(n.sum())]] = True
        return best_of(rows, units, norms, ids, np.flatnonzero(visited), query, query_id, k)


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 5, settings: Settings = Settings()) -> DataFrame:
    """query_id, rank, vec_id, score over vectors(vec_id, vector) and queries of the same columns."""
    s = settings
    ready = lambda df: usable(df.select(F.col("vec_id").cast("long").alias("vec_id"), "vector"))
    mark = F.xxhash64("vector")
    base = written(_with_keys(ready(vectors), s, False).withColumn("mark", mark), "ann-vectors")
    asked = written(_with_keys(ready(queries).distinct(), s, True).withColumn("mark", mark), "ann-queries")
    size = base.agg(F.coalesce(F.sum(F.size("keys") * F.size("vector")), F.lit(0)).alias("n")).first()["n"]
    shards = max(1, math.ceil(size / s.shard_values))
    posted = base.select(F.explode("keys").alias("key"), "vec_id", "mark", "vector")
    parts = F.ceil(F.col("rows") / F.lit(s.hot_rows)).cast("int")
    hot = written(posted.groupBy("key").agg(F.count(F.lit(1)).alias("rows")).where(F.col("rows") > s.hot_rows).select("key", parts.alias("parts")), "ann-hot")
    shard = lambda part: F.pmod(F.xxhash64("key", part), F.lit(shards)).cast("int").alias("shard")
    own_part = F.pmod(F.xxhash64("vec_id", F.lit(7)), F.coalesce("parts", F.lit(1))).cast("int")
    posted = posted.join(hot, "key", "left").select(shard(own_part), F.lit(False).alias("asks"), "key", "vec_id", "mark", "vector", F.array().cast("array<bigint>").alias("keys"))
    probes = asked.select("vec_id", "mark", F.explode("keys").alias("key")).join(hot, "key", "left")
    probes = probes.withColumn("part", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1)))
    probes = probes.select("vec_id", "mark", shard(F.col("part")), "key").groupBy("vec_id", "mark", "shard").agg(F.array_sort(F.collect_set("key")).alias("keys"))
    probes = probes.join(asked.select("vec_id", "mark", "vector"), ["vec_id", "mark"]).select("shard", F.lit(True).alias("asks"), F.lit(0).cast("bigint").alias("key"), "vec_id", "mark", "vector", "keys")
    dealt = posted.unionByName(probes).repartition(shards, "shard").sortWithinPartitions("shard", "asks")

    def search(batches):
        number, held, own = None, [], None
        for batch in batches:
            for one, frame in batch.groupby("shard", sort=False):
                if one != number:
                    number, held, own = one, [], None
                vectors_, asks = frame[~frame["asks"]], frame[frame["asks"]]
                if len(vectors_):
                    held.append(vectors_[["key", "vec_id", "mark", "vector"]])
                if len(asks) and own is None and held:
                    own, held = _Shard(held), []
                if own is None:
                    continue
                found = [(i, m, *own.search(i, np.asarray(v, np.float64), np.asarray(keys), k)) for i, m, v, keys in zip(asks["vec_id"], asks["mark"], asks["vector"], asks["keys"])]
                lengths = [len(f[2]) for f in found]
                if sum(lengths):
                    yield pd.DataFrame({
                        "query_id": np.repeat([f[0] for f in found], lengths), "mark": np.repeat([f[1] for f in found], lengths),
                        "vec_id": np.concatenate([f[2] for f in found]), "score": np.concatenate([f[3] for f in found]),
                    })

    found = dealt.mapInPandas(search, "query_id bigint, mark bigint, vec_id bigint, score double").distinct()
    order = Window.partitionBy("query_id", "mark").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
