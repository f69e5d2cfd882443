from itertools import combinations, permutations, product

import pytest

from dcmine.functions.logic import closed, facts, minimize_for_checking, mirror_mask, satisfiable
from dcmine.functions.model import Group, PredicateSpace, format_dc, parse_dc
from dcmine.operators.classify import classify, non_fd_share
from dcmine.operators.inversion import cover_search, invert_branching, invert_incremental, is_valid, maximal_evidence
from dcmine.sources.tables import PARCELS

NAMES, ORDERED = ("id", "sender", "route", "depot", "weight", "fee"), (1, 0, 0, 0, 1, 1)
SPACE = PredicateSpace(tuple(Group(n, n, bool(o)) for n, o in zip(NAMES, ORDERED)))


def evidence(rows=PARCELS, space=SPACE, names=NAMES):
    out = []
    for a, b in permutations(rows, 2):
        e = 0
        for g, x in enumerate(space.groups):
            left, right = a[names.index(x.left)], (a if x.single else b)[names.index(x.right)]
            e |= space.outcome_masks[g][0 if left < right else 1 if left == right else 2]
        out.append(e)
    return out


def minimal_by_trial():
    """All combinations of operators that one pair of values can meet at once, tried one by one."""
    own, options = set(evidence()), []
    for g, x in enumerate(SPACE.groups):
        at = [1 << i for i, p in enumerate(SPACE.predicates) if p.group == g]
        met = [sum(b for b in at if m & b) for m in SPACE.outcome_masks[g]]
        options.append([sum(s) for n in range(len(at) + 1) for s in combinations(at, n) if any(sum(s) & ~m == 0 for m in met)])
    holds = {m for m in map(sum, product(*options)) if all(m & ~e for e in own)}
    return sorted(m for m in holds if not any(m & ~(1 << i) in holds for i in range(24) if m >> i & 1))


def test_space_and_evidence():
    assert len(SPACE.predicates) == 24
    assert len(evidence()) == 42 and len(set(evidence())) < 42


def test_all_inverters_give_the_minimal_constraints():
    found = invert_incremental(evidence(), SPACE)
    assert sorted(found) == minimal_by_trial()
    assert found == invert_branching(evidence(), SPACE) == cover_search(evidence(), SPACE) == cover_search(evidence(), SPACE, True)
    assert found == invert_incremental(reversed(evidence()), SPACE)


def test_inversion_can_go_on_from_saved_constraints():
    own = sorted(set(evidence()))
    assert invert_incremental(own, SPACE, start=invert_incremental(own[:4], SPACE)) == invert_incremental(own, SPACE)


def test_result_is_valid_minimal_satisfiable_antichain():
    own, found = evidence(), invert_branching(evidence(), SPACE)
    for m in found:
        assert is_valid(m, own) and satisfiable(SPACE, m)
        assert all(not is_valid(m & ~(1 << i), own) for i in range(24) if m >> i & 1 and m.bit_count() > 1)
    assert {mirror_mask(SPACE, m) for m in found} == set(found)


def test_size_bound():
    found = invert_branching(evidence(), SPACE)
    for s in (1, 2, 3):
        assert invert_branching(evidence(), SPACE, s) == [m for m in found if m.bit_count() <= s]


def test_fees_rise_with_weight_within_a_route_only():
    found = invert_branching(evidence(), SPACE)
    everywhere = SPACE.mask("t.weight < u.weight", "t.fee > u.fee")
    routes = SPACE.mask("t.route = u.route", "t.weight < u.weight", "t.fee > u.fee")
    assert sum(everywhere & ~e == 0 for e in evidence()) == 2
    assert routes in found


def test_kinds_of_constraints():
    found = invert_branching(evidence(), SPACE)
    key = SPACE.mask("t.id = u.id")
    assert key in found and classify(SPACE, key) == "ucc"
    fd = SPACE.mask("t.route = u.route", "t.depot != u.depot")
    assert fd in found and classify(SPACE, fd) == "fd"
    assert 0 < non_fd_share(SPACE, found) < 1


def test_implication_example():
    m = SPACE.mask("t.id < u.id", "t.weight > u.weight")
    implied, can = closed(facts(SPACE, m))
    assert can and {("t.id", "<=", "u.id"), ("t.id", "!=", "u.id"), ("t.weight", ">=", "u.weight"), ("t.weight", "!=", "u.weight")} <= implied
    shorter, twin = SPACE.mask("t.id <= u.id", "t.weight > u.weight"), SPACE.mask("t.id >= u.id", "t.weight < u.weight")
    assert len(minimize_for_checking(SPACE, [m, shorter, twin])) == 1


def test_contradictions():
    cross = PredicateSpace((Group("a", "a", True), Group("a", "b", True, single=True), Group("b", "a", True), Group("b", "b", True)))
    assert not satisfiable(SPACE, SPACE.mask("t.id < u.id", "t.id > u.id"))
    assert not satisfiable(SPACE, SPACE.mask("t.id <= u.id", "t.id >= u.id", "t.id != u.id"))
    assert not satisfiable(cross, cross.mask("t.a > u.a", "t.a <= t.b", "t.b < u.a"))
    assert satisfiable(cross, cross.mask("t.a > u.a", "t.a <= t.b"))


def test_maximal_evidence_when_not_closed():
    open_ = PredicateSpace((Group("a", "a", True, ops=("<=", ">=")),))
    assert maximal_evidence([0b01, 0b11], open_) == [0b11]


def test_parse_and_format():
    parts = parse_dc("not(t.a = u.a and u.b > t.c)")
    assert format_dc(parts) == "t.a = u.a & t.c < u.b"
    with pytest.raises(ValueError):
        parse_dc("t.a ~ u.a")


def test_no_pairs_leave_every_predicate_a_constraint():
    assert invert_branching([], SPACE) == invert_incremental([], SPACE) == [1 << i for i in range(24)]


def test_many_predicates_use_more_words():
    wide = PredicateSpace(tuple(Group(f"c{i}", f"c{i}", True) for i in range(40)))
    assert len(wide.words) == 2
    key = (0, 1)
    assert len(wide.unpack(key)) == 40
