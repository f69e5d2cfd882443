"""Operands, predicates, predicate spaces and denial constraints.

A predicate compares an attribute of t with an attribute of u, or two attributes of t. A space is a list of operand pairs
(groups), each with the operators it allows; a predicate is a bit, a conjunction or an evidence an integer mask. What a
pair of rows satisfies is told by one outcome per group (less, equal, greater, or equal and not), which packs into words.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from functools import cached_property

#: Operators of the two attribute classes, in bit order.
ORDER_OPS, EQUAL_OPS = ("=", "!=", "<", "<=", ">", ">="), ("=", "!=")
#: Outcomes of comparing two operands, and those that satisfy each operator (bit 0 less, 1 equal, 2 greater).
LESS, EQUAL, GREATER = 0, 1, 2
ALLOWED = {"=": 0b010, "!=": 0b101, "<": 0b001, "<=": 0b011, ">": 0b100, ">=": 0b110}
SWAPPED = {"=": "=", "!=": "!=", "<": ">", "<=": ">=", ">": "<", ">=": "<="}
NEGATED = {"=": "!=", "!=": "=", "<": ">=", "<=": ">", ">": "<=", ">=": "<"}
#: Bits of a packed word.
WORD = 62


@dataclass(frozen=True)
class Group:
    """An operand pair: t.left against u.right, or against t.right if single."""

    left: str
    right: str
    ordered: bool
    single: bool = False
    ops: tuple[str, ...] = ()

    def operators(self) -> tuple[str, ...]:
        return self.ops or (ORDER_OPS if self.ordered else EQUAL_OPS)

    @property
    def name(self) -> str:
        return f"t.{self.left}|{'t' if self.single else 'u'}.{self.right}"


@dataclass(frozen=True)
class Predicate:
    group: int
    left: str
    op: str
    right: str
    single: bool = False

    def __str__(self) -> str:
        return f"t.{self.left} {self.op} {'t' if self.single else 'u'}.{self.right}"


@dataclass(frozen=True)
class PredicateSpace:
    groups: tuple[Group, ...]
    columns: tuple[str, ...] = field(default=())

    @cached_property
    def predicates(self) -> tuple[Predicate, ...]:
        return tuple(Predicate(g, x.left, op, x.right, x.single) for g, x in enumerate(self.groups) for op in x.operators())

    @cached_property
    def full(self) -> int:
        return (1 << len(self.predicates)) - 1

    @cached_property
    def index(self) -> dict[str, int]:
        return {str(p): i for i, p in enumerate(self.predicates)}

    @cached_property
    def attributes(self) -> tuple[str, ...]:
        named = [a for g in self.groups for a in (g.left, g.right)]
        return tuple(dict.fromkeys(named))

    @cached_property
    def outcome_masks(self) -> tuple[tuple[int, int, int], ...]:
        """Per group the predicates that each outcome satisfies."""
        out = []
        for g in range(len(self.groups)):
            own = [(i, p.op) for i, p in enumerate(self.predicates) if p.group == g]
            out.append(tuple(sum(1 << i for i, op in own if ALLOWED[op] >> o & 1) for o in (LESS, EQUAL, GREATER)))
        return tuple(out)

    @cached_property
    def allowed(self) -> tuple[int, ...]:
        """Per predicate the outcomes it allows, three bits a group, all of other groups."""
        everything = (1 << 3 * len(self.groups)) - 1
        return tuple(everything & ~(0b111 << 3 * p.group) | ALLOWED[p.op] << 3 * p.group for p in self.predicates)

    @cached_property
    def words(self) -> tuple[tuple[tuple[int, int], ...], ...]:
        """Per word of a packed key its (group, shift): two bits for an ordered group, one for an equality group."""
        out, at = [[]], 0
        for g, x in enumerate(self.groups):
            size = 2 if x.ordered else 1
            if at + size > WORD:
                out.append([])
                at = 0
            out[-1].append((g, at))
            at += size
        return tuple(map(tuple, out))

    def unpack(self, key: tuple[int, ...]) -> tuple[int, ...]:
        """Outcome of each group; equality groups have EQUAL or LESS (unequal)."""
        out = [0] * len(self.groups)
        for word, places in zip(key, self.words):
            for g, shift in places:
                out[g] = word >> shift & 3 if self.groups[g].ordered else word >> shift & 1
        return tuple(out)

    def evidence(self, key: tuple[int, ...]) -> int:
        return sum(self.outcome_masks[g][o] for g, o in enumerate(self.unpack(key)))

    @cached_property
    def is_complement_closed(self) -> bool:
        return all(NEGATED[op] in g.operators() for g in self.groups for op in g.operators())

    @cached_property
    def mirror_bits(self) -> tuple[int | None, ...]:
        """Per predicate the bit of the same comparison with t and u exchanged; None where the space lacks it."""
        out = []
        for p in self.predicates:
            twin = None if p.single else f"t.{p.right} {SWAPPED[p.op]} u.{p.left}"
            out.append(self.index.get(twin) if twin else None)
        return tuple(out)

    @cached_property
    def is_mirror_closed(self) -> bool:
        return all(b is not None for b in self.mirror_bits)

    @cached_property
    def shares_operands(self) -> bool:
        """Whether order between groups matters: some operand is in more than one group."""
        seen: list[tuple[str, str]] = [x for g in self.groups for x in {("t", g.left), ("t" if g.single else "u", g.right)}]
        return len(seen) != len(set(seen))

    def mask(self, *predicates: str) -> int:
        return sum(1 << self.index[p] for p in predicates)

    def text(self, mask: int) -> str:
        return " & ".join(str(self.predicates[i]) for i in bits(mask))


def bits(mask: int):
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def parse_predicate(text: str) -> tuple[str, str, str, str, str]:
    """(variable, attribute, operator, variable, attribute)."""
    m = re.fullmatch(r"\s*([tu])\.(\w+)\s*(=|!=|<>|<=|>=|<|>)\s*([tu])\.(\w+)\s*", text)
    if not m:
        raise ValueError(f"no predicate: {text!r}")
    a, x, op, b, y = m.groups()
    return a, x, "!=" if op == "<>" else op, b, y


def parse_dc(text: str) -> list[tuple[str, str, str, str, str]]:
    """Reads `not(p and q)`, `p & q` or `p and q`; comparisons with u on the left are turned round."""
    inner = text.strip()
    if m := re.fullmatch(r"(?is)not\s*\((.*)\)", inner):
        inner = m[1]
    out = []
    for part in re.split(r"\s*&\s*|\s+and\s+", inner, flags=re.I):
        a, x, op, b, y = parse_predicate(part)
        out.append((b, y, SWAPPED[op], a, x) if (a, b) == ("u", "t") else (a, x, op, b, y))
    return out


def format_dc(parts: list[tuple[str, str, str, str, str]]) -> str:
    return " & ".join(f"{a}.{x} {op} {b}.{y}" for a, x, op, b, y in parts)
