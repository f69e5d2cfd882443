"""Refiners: from a cluster pair to cluster pairs whose row pairs also satisfy one predicate, or a pair of inequalities.

A cluster pair (l, r) stands for all pairs of a left row and a right row that are different rows. Sides hold numpy columns;
clusters are arrays of places in them. All refiners are generators, so that a pair can be refined further before the next
is made.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

Pair = tuple[np.ndarray, np.ndarray]


@dataclass
class Side:
    rid: np.ndarray
    columns: dict[str, np.ndarray]


def useful(left: Side, right: Side, l: np.ndarray, r: np.ndarray) -> bool:
    """Whether a pair holds two different rows."""
    if not len(l) or not len(r):
        return False
    return len(l) > 1 or len(r) > 1 or left.rid[l[0]] != right.rid[r[0]]


def holds(op: str, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return {"=": np.equal, "!=": np.not_equal, "<": np.less, "<=": np.less_equal, ">": np.greater, ">=": np.greater_equal}[op](a, b)


def refine_filter(left: Side, right: Side, l: np.ndarray, r: np.ndarray, a: str, op: str, b: str, on: str = "t") -> Iterator[Pair]:
    """A predicate within one row, of the left side or (on="u") of the right one."""
    if on == "t":
        l = l[holds(op, left.columns[a][l], left.columns[b][l])]
    else:
        r = r[holds(op, right.columns[a][r], right.columns[b][r])]
    if useful(left, right, l, r):
        yield l, r


def _groups(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Distinct values, and the places of each, in order."""
    order = np.argsort(values, kind="stable")
    distinct, first = np.unique(values[order], return_index=True)
    return distinct, order, np.split(order, first[1:]) if len(distinct) else []


def refine_equal(left: Side, right: Side, l: np.ndarray, r: np.ndarray, a: str, b: str) -> Iterator[Pair]:
    """Equi-join of the clusters: a pair for each common value."""
    x, _, own = _groups(left.columns[a][l])
    y, _, theirs = _groups(right.columns[b][r])
    _, i, j = np.intersect1d(x, y, assume_unique=True, return_indices=True)
    # Most groups of a key hold one row on both sides, the same one: they're dropped at once.
    first_l, first_r = (np.array([g[0] for g in gs], np.int64) for gs in (own, theirs))
    alone = np.array([len(own[p]) == 1 == len(theirs[q]) for p, q in zip(i, j)], bool)
    if len(i):
        keep = ~(alone & (left.rid[l[first_l[i]]] == right.rid[r[first_r[j]]]))
        i, j = i[keep], j[keep]
    for p, q in zip(i, j):
        pl, pr = l[own[p]], r[theirs[q]]
        if useful(left, right, pl, pr):
            yield pl, pr


def refine_unequal(left: Side, right: Side, l: np.ndarray, r: np.ndarray, a: str, b: str) -> Iterator[Pair]:
    """Anti-join with clusters: each left group with the right side less its equals; all left rows without equals in one pair."""
    x, _, own = _groups(left.columns[a][l])
    values = right.columns[b][r]
    present = np.isin(x, values, assume_unique=False)
    alone = [own[i] for i in np.flatnonzero(~present)]
    if alone:
        pl = l[np.sort(np.concatenate(alone))]
        if useful(left, right, pl, r):
            yield pl, r
    for i in np.flatnonzero(present):
        pl, pr = l[own[i]], r[values != x[i]]
        if useful(left, right, pl, pr):
            yield pl, pr


def refine_order(left: Side, right: Side, l: np.ndarray, r: np.ndarray, a: str, op: str, b: str) -> Iterator[Pair]:
    """Sorted right side: what a left value satisfies is a suffix (<, <=) or prefix (>, >=); left rows of one cut go together."""
    order = np.argsort(right.columns[b][r], kind="stable")
    r, values = r[order], right.columns[b][r][order]
    mine = left.columns[a][l]
    cut = np.searchsorted(values, mine, side="right" if op in ("<", ">=") else "left")
    keep = cut < len(r) if op in ("<", "<=") else cut > 0
    l, cut = l[keep], cut[keep]
    at = np.argsort(cut, kind="stable")
    l, cut = l[at], cut[at]
    for s in np.flatnonzero(np.r_[True, cut[1:] != cut[:-1]]) if len(cut) else ():
        c = cut[s]
        pl = l[s : np.searchsorted(cut, c, side="right")]
        pr = r[c:] if op in ("<", "<=") else r[:c]
        if useful(left, right, pl, pr):
            yield pl, pr


def refine_order_pair(left: Side, right: Side, l: np.ndarray, r: np.ndarray, p: tuple[str, str, str], q: tuple[str, str, str], merge: bool = True) -> Iterator[Pair]:
    """Two inequalities in one sorted pass.

    Left rows come in the order in which the right rows that satisfy the first inequality only grow; those are switched on in
    a bitset laid out by the second attribute, where the second inequality is a range. Left rows with equal values are one
    step; steps with the same partners are joined if merge is set. Left rows without any partner are left out beforehand, by
    the extreme of the second attribute over the rows switched on."""
    (a, first, b), (c, second, d) = p, q
    la, lc, rb, rd = left.columns[a][l], left.columns[c][l], right.columns[b][r], right.columns[d][r]
    rising = first in (">", ">=")  # smaller right values satisfy, so larger left values have more partners
    by_first = np.argsort(rb, kind="stable")
    sorted_b = rb[by_first]
    side = {">": "left", ">=": "right", "<": "right", "<=": "left"}[first]
    cut = np.searchsorted(sorted_b, la, side=side)
    on = cut if rising else len(r) - cut  # how many right rows satisfy the first inequality
    entering = by_first if rising else by_first[::-1]
    by_second = np.argsort(rd, kind="stable")
    rank = np.empty(len(r), np.int64)
    rank[by_second] = np.arange(len(r))
    sorted_d = rd[by_second]
    upper = second in ("<", "<=")
    edge = np.searchsorted(sorted_d, lc, side={"<": "right", "<=": "left", ">": "left", ">=": "right"}[second])
    best = np.maximum.accumulate(rank[entering]) if upper else np.minimum.accumulate(rank[entering])
    reach = best[np.maximum(on, 1) - 1] if len(r) else np.zeros(len(l), np.int64)
    keep = (on > 0) & ((reach >= edge) if upper else (reach < edge))
    l, on, edge = l[keep], on[keep], edge[keep]
    order = np.lexsort((edge, on))
    l, on, edge = l[order], on[order], edge[order]
    steps = np.flatnonzero(np.r_[True, (on[1:] != on[:-1]) | (edge[1:] != edge[:-1])]) if len(l) else []
    switched, done = np.zeros(len(r), bool), 0
    held: tuple[list[np.ndarray], np.ndarray] | None = None
    for k, s in enumerate(steps):
        e = steps[k + 1] if k + 1 < len(steps) else len(l)
        switched[rank[entering[done : on[s]]]] = True
        done = on[s]
        range_ = switched[edge[s] :] if upper else switched[: edge[s]]
        partners = np.flatnonzero(range_) + (edge[s] if upper else 0)
        if held is not None and merge and np.array_equal(held[1], partners):
            held[0].append(l[s:e])
            continue
        if held is not None:
            pl, pr = np.concatenate(held[0]), r[by_second[held[1]]]
            if useful(left, right, pl, pr):
                yield pl, pr
        held = ([l[s:e]], partners)
    if held is not None:
        pl, pr = np.concatenate(held[0]), r[by_second[held[1]]]
        if useful(left, right, pl, pr):
            yield pl, pr


def refine_naive(left: Side, right: Side, l: np.ndarray, r: np.ndarray, a: str, op: str, b: str) -> Iterator[Pair]:
    """All pairs one by one: what the other refiners are tested against."""
    for i in l:
        for j in r:
            if left.rid[i] != right.rid[j] and holds(op, left.columns[a][i], right.columns[b][j]):
                yield np.array([i]), np.array([j])


def refine(left: Side, right: Side, pair: Pair, step: tuple) -> Iterator[Pair]:
    """step: ("filter", a, op, b), ("one", a, op, b) or ("two", (a, op, b), (c, op, d), merge)."""
    l, r = pair
    if step[0] == "filter":
        return refine_filter(left, right, l, r, *step[1:])
    if step[0] == "two":
        return refine_order_pair(left, right, l, r, step[1], step[2], step[3])
    _, a, op, b = step
    if op == "=":
        return refine_equal(left, right, l, r, a, b)
    if op == "!=":
        return refine_unequal(left, right, l, r, a, b)
    return refine_order(left, right, l, r, a, op, b)
