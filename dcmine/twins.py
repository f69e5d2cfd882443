"""DuckDB twins of discovery over any predicate space, sharing no code with it but the space's description.

Evidence of all row pairs as bit masks; predicate sets grown by a predicate that one of the pairs lacks, as long as each of theirs is
the only one that some pair lacks; a set that no pair has in full is a minimal constraint, if values exist that could meet it. That
is tried, not derived: attributes that are compared with each other get all values of a domain with one value for each of them.
"""

from __future__ import annotations

from dcmine.functions.model import PredicateSpace


def _wide(mask: int) -> str:
    return f"{mask}::HUGEINT"


def _group_case(space: PredicateSpace, g: int, a: str, b: str) -> str:
    less, equal, more = (_wide(m) for m in space.outcome_masks[g])
    if space.groups[g].ordered:
        return f"CASE WHEN {a} < {b} THEN {less} WHEN {a} = {b} THEN {equal} ELSE {more} END"
    return f"CASE WHEN {a} = {b} THEN {equal} ELSE {less} END"


def masks_sql(space: PredicateSpace, rows: str) -> str:
    """CTEs r and ev(e)."""
    names = ", ".join(dict.fromkeys(x for g in space.groups for x in (g.left, g.right)))
    terms = " + ".join(_group_case(space, i, f"t.{g.left}", f"{'t' if g.single else 'u'}.{g.right}") for i, g in enumerate(space.groups))
    return f"r AS MATERIALIZED (SELECT row_number() OVER () AS id, {names} FROM ({rows})), ev AS MATERIALIZED (SELECT DISTINCT {terms} AS e FROM r t JOIN r u ON t.id <> u.id)"


def _linked(space: PredicateSpace) -> list[list[int]]:
    """Groups by attributes that are compared with each other, directly or through others."""
    parts: list[tuple[set[str], list[int]]] = []
    for i, g in enumerate(space.groups):
        names, own = {g.left, g.right}, [i]
        for part in [p for p in parts if p[0] & names]:
            names, own = names | part[0], own + part[1]
            parts.remove(part)
        parts.append((names, own))
    return [sorted(own) for _, own in parts]


def possible_sql(space: PredicateSpace) -> tuple[str, str]:
    """CTEs of the masks that values can have, and the condition that a set p can be met."""
    ctes, conditions = [], []
    for n, own in enumerate(_linked(space)):
        bits = sum(1 << k for k, p in enumerate(space.predicates) if p.group in own)
        names = sorted({x for i in own for x in (space.groups[i].left, space.groups[i].right)})
        if len(names) == 1:
            options = {m for i in own for m in (space.outcome_masks[i] if space.groups[i].ordered else space.outcome_masks[i][:2])}
            conditions.append("(" + " OR ".join(f"p & {_wide(bits)} & ~{_wide(m)} = 0" for m in sorted(options)) + ")")
            continue
        values = [f"{v}_{x}" for v in "tu" for x in names]
        domains = ", ".join(f"range({len(values)}) d_{v}({v})" for v in values)
        terms = " + ".join(_group_case(space, i, f"t_{space.groups[i].left}", f"{'t' if space.groups[i].single else 'u'}_{space.groups[i].right}") for i in own)
        ctes.append(f"w{n} AS MATERIALIZED (SELECT DISTINCT {terms} AS w FROM {domains})")
        conditions.append(f"EXISTS (SELECT 1 FROM w{n} WHERE p & {_wide(bits)} & ~w = 0)")
    return ", ".join(ctes), " AND ".join(conditions)


def constraints_sql(space: PredicateSpace, rows: str, most: int | None = None) -> str:
    """dc, size. Pairs' masks are numbered; a set knows as bit strings which of them it isn't part of, and because of one predicate only."""
    n = len(space.predicates)
    worlds, possible = possible_sql(space)
    ctes = [
        masks_sql(space, rows),
        worlds,
        "evn AS MATERIALIZED (SELECT e, row_number() OVER (ORDER BY bit_count(e) DESC, e) AS nth FROM ev)",
        f"lack AS MATERIALIZED (SELECT nth, list(i::INTEGER ORDER BY i) AS lacks FROM evn, range({n}) x(i) WHERE e & (1::HUGEINT << i::INTEGER) = 0 GROUP BY nth)",
        f"miss AS MATERIALIZED (SELECT i::INTEGER AS i, string_agg(CASE WHEN e & (1::HUGEINT << i::INTEGER) = 0 THEN '1' ELSE '0' END, '' ORDER BY nth)::BIT AS m FROM evn, range({n}) x(i) GROUP BY i)",
        "every AS MATERIALIZED (SELECT list(m ORDER BY i) AS ms FROM miss)",
        "none AS MATERIALIZED (SELECT repeat('0', count(*)::INTEGER)::BIT AS z FROM evn)",
        # The first mask that has all of a set: one predicate that it lacks must join, and each predicate must stay the only one for some mask.
        "g(els, p, once, ever) AS (SELECT []::INTEGER[], 0::HUGEINT, z, z FROM none UNION SELECT els, p, once, ever FROM (SELECT list_sort(list_append(els, i)) AS els, p | (1::HUGEINT << i) AS p, (once & ~m) | (m & ~ever) AS once, ever | m AS ever"
        f" FROM (SELECT els, p, once, ever, unnest(lacks) AS i FROM g JOIN lack ON nth = bit_position('0'::BIT, ever) WHERE len(els) < {most or n}) o JOIN miss USING (i)) c, every"
        f" WHERE list_bool_and(list_transform(els, lambda j: bit_count(once & ms[j + 1]) > 0)) AND {possible})",
    ]
    text = "concat_ws(' & ', " + ", ".join(f"CASE WHEN p & {_wide(1 << i)} <> 0 THEN '{x}' END" for i, x in enumerate(space.predicates)) + ")"
    return f"WITH RECURSIVE {', '.join(x for x in ctes if x)} SELECT {text} AS dc, CAST(len(els) AS INTEGER) AS size FROM g WHERE p <> 0 AND bit_position('0'::BIT, ever) = 0"
