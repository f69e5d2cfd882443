"""Order reasoning over conjunctions of predicates: satisfiability, what is implied, mirrors, and which constraints need checking."""

from __future__ import annotations

from dcmine.functions.model import PredicateSpace, SWAPPED, bits

Fact = tuple[str, str, str]


def facts(space: PredicateSpace, mask: int) -> frozenset[Fact]:
    """Predicates as comparisons of operand names."""
    out = set()
    for i in bits(mask):
        p = space.predicates[i]
        out.add((f"t.{p.left}", p.op, f"{'t' if p.single else 'u'}.{p.right}"))
    return frozenset(out)


def mirrored(own: frozenset[Fact]) -> frozenset[Fact]:
    swap = {"t": "u", "u": "t"}
    return frozenset((swap[a[0]] + a[1:], op, swap[b[0]] + b[1:]) for a, op, b in own)


def oriented(own: frozenset[Fact]) -> frozenset[Fact]:
    """One writing for each comparison."""
    return frozenset((a, op, b) if a <= b else (b, SWAPPED[op], a) for a, op, b in own)


def closed(own: frozenset[Fact], rules: str = "closure") -> tuple[frozenset[Fact], bool]:
    """All comparisons that follow, in one writing, and whether the conjunction can hold.

    Known is, per ordered pair of operands, at most (<=) and below (<), and per pair unequal. At most is transitive, below if
    one step is; at most both ways means equal; unequal with at most means below; unequal carries over equals. With
    rules="listed" each rule is applied once, which is sound but may miss what follows from several steps."""
    at_most, below, unequal = set(), set(), set()
    for a, op, b in own:
        if op in ("=", "<=", "<"):
            at_most.add((a, b))
        if op in ("=", ">=", ">"):
            at_most.add((b, a))
        if op == "<":
            below.add((a, b))
        if op == ">":
            below.add((b, a))
        if op in ("!=", "<", ">"):
            unequal |= {(a, b), (b, a)}
    while True:
        size = len(at_most) + len(below) + len(unequal)
        for a, b in list(at_most):
            for c, d in list(at_most):
                if b == c:
                    at_most.add((a, d))
                    if (a, b) in below or (c, d) in below:
                        below.add((a, d))
        for a, b in list(at_most):
            if (a, b) in unequal:
                below.add((a, b))
            if (b, a) in at_most:
                unequal |= {p for c, d in list(unequal) if c == a for p in ((b, d), (d, b))}
        unequal |= below | {(b, a) for a, b in below}
        if rules == "listed" or len(at_most) + len(below) + len(unequal) == size:
            break
    out = set()
    for a, b in at_most:
        if a != b:
            out.add((a, "<=", b))
            if (b, a) in at_most:
                out.add((a, "=", b))
    out |= {(a, "<", b) for a, b in below} | {(a, "!=", b) for a, b in unequal}
    out |= {(b, SWAPPED[op], a) for a, op, b in out}
    return oriented(frozenset(out)), not any(a == b for a, b in below | unequal)


def satisfiable(space: PredicateSpace, mask: int) -> bool:
    state = (1 << 3 * len(space.groups)) - 1
    for i in bits(mask):
        state &= space.allowed[i]
        if not state >> 3 * space.predicates[i].group & 7:
            return False
    if not space.shares_operands:
        return True
    return closed(facts(space, mask))[1]


def mirror_mask(space: PredicateSpace, mask: int) -> int | None:
    out = 0
    for i in bits(mask):
        if space.mirror_bits[i] is None:
            return None
        out |= 1 << space.mirror_bits[i]
    return out


def minimize_for_checking(space: PredicateSpace, masks: list[int], rules: str = "closure", use_symmetry: bool = True) -> list[int]:
    """Constraints whose violations take in those of all given ones, up to exchanging t and u.

    One is redundant if what it implies holds all predicates of another, or of the other's mirror. First short ones are kept
    and what they cover is dropped; then the kept are walked backwards, so that one of each set of equals stays."""
    written = {m: oriented(facts(space, m)) for m in masks}
    mirrors = {m: oriented(mirrored(facts(space, m))) for m in masks} if use_symmetry else {}
    implied = {m: closed(facts(space, m), rules)[0] | written[m] for m in masks}

    def finds(by: int, m: int) -> bool:
        return written[by] <= implied[m] or use_symmetry and mirrors[by] <= implied[m]

    holders: dict[Fact, list[int]] = {}
    kept: list[int] = []
    for m in sorted(masks, key=lambda x: (x.bit_count(), x)):
        near = {k for f in implied[m] for k in holders.get(f, ())}
        if any(finds(k, m) for k in near):
            continue
        kept.append(m)
        for f in (min(written[m]), *((min(mirrors[m]),) if use_symmetry else ())):
            holders.setdefault(f, []).append(m)
    alive = set(kept)
    for m in reversed(kept):
        near = {k for f in implied[m] for k in holders.get(f, ()) if k != m and k in alive}
        if any(finds(k, m) for k in near):
            alive.discard(m)
    return [m for m in kept if m in alive]
