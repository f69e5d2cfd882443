"""Kinds of constraints: keys, functional and order dependencies, and the rest."""

from __future__ import annotations

from dcmine.functions.model import PredicateSpace, bits


def classify(space: PredicateSpace, mask: int) -> str:
    """ucc: equalities of single attributes; fd: those and one inequality (!=); od: two order comparisons, one each way; other."""
    own = [space.predicates[i] for i in bits(mask)]
    if any(p.single or p.left != p.right for p in own):
        return "other"
    ops = sorted(p.op for p in own)
    if all(op == "=" for op in ops):
        return "ucc"
    if ops.count("!=") == 1 and len(own) > 1 and ops.count("=") == len(own) - 1:
        return "fd"
    if len(own) == 2 and all(op in ("<", "<=", ">", ">=") for op in ops) and own[0].left != own[1].left:
        return "od"
    return "other"


def non_fd_share(space: PredicateSpace, masks: list[int]) -> float:
    """Share of constraints that neither a key nor a functional dependency expresses."""
    return sum(classify(space, m) not in ("ucc", "fd") for m in masks) / len(masks) if masks else 0.0
