"""Checking given constraints: violating pairs, rows and counts as plain joins and aggregates that Catalyst plans.

Equalities of t and u become join keys, predicates within a row become filters on one side, the rest a residual condition.
Keys, functional dependencies and order dependencies have ways without pairs.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from dcmine.functions.model import parse_dc


def _compare(a: Column, op: str, b: Column) -> Column:
    """Nulls equal each other and come first, as in discovery."""
    equal = a.eqNullSafe(b)
    if op == "=":
        return equal
    if op == "!=":
        return ~equal
    less = F.coalesce(a < b, a.isNull() & b.isNotNull())
    more = F.coalesce(a > b, a.isNotNull() & b.isNull())
    return {"<": less, "<=": ~more, ">": more, ">=": ~less}[op]


def violation_condition(dc_text: str, t: str = "t", u: str = "u") -> Column:
    name = {"t": t, "u": u}
    out = F.lit(True)
    for a, x, op, b, y in parse_dc(dc_text):
        out = out & _compare(F.col(f"{name[a]}.{x}"), op, F.col(f"{name[b]}.{y}"))
    return out


def violations(df: DataFrame, dc_text: str, id_column: str) -> DataFrame:
    """t, u: ids of ordered pairs of different rows that break the constraint. The id must be unique."""
    cond = violation_condition(dc_text) & (F.col(f"t.{id_column}") != F.col(f"u.{id_column}"))
    return df.alias("t").join(df.alias("u"), cond).select(F.col(f"t.{id_column}").alias("t"), F.col(f"u.{id_column}").alias("u"))


def check_dc(df: DataFrame, dc_text: str, id_column: str) -> DataFrame:
    """One row: violating ordered pairs, and rows that stand on the left of one. The id must be unique.

    Rows that have the same values in the constraint's columns break it alike: values are joined, with their numbers of rows."""
    names = list(dict.fromkeys(c for _, x, _, _, y in parse_dc(dc_text) for c in (x, y)))
    keys = [f"k{i}" for i in range(len(names))]
    values = df.groupBy(*names).agg(F.count(id_column).alias("__n"))
    same = F.lit(True)
    for c in names:
        same = same & F.col(f"t.{c}").eqNullSafe(F.col(f"u.{c}"))
    met = F.col("u.__n") - same.cast("bigint")  # a row isn't its own partner
    joined = values.alias("t").join(values.alias("u"), violation_condition(dc_text)).select(*(F.col(f"t.{c}").alias(k) for c, k in zip(names, keys)), F.col("t.__n").alias("n"), met.alias("met"))
    left = joined.groupBy(*keys, "n").agg(F.sum("met").alias("met")).where("met > 0")
    return left.agg(F.coalesce(F.sum(F.col("n") * F.col("met")), F.lit(0)).alias("pairs"), F.coalesce(F.sum("n"), F.lit(0)).alias("rows"))


def key_violations(df: DataFrame, columns: list[str]) -> DataFrame:
    """Ordered pairs that agree on all columns, from group sizes alone."""
    sizes = df.groupBy(*columns).count()
    return sizes.agg(F.coalesce(F.sum(F.col("count") * (F.col("count") - 1)), F.lit(0)).alias("pairs"))


def fd_violations(df: DataFrame, determinant: list[str], dependent: str) -> DataFrame:
    """Groups of the determinant with more than one dependent value, and their number of values; no pairs are made."""
    values = df.groupBy(*determinant, dependent).count()
    return values.groupBy(*determinant).agg(F.count(F.lit(1)).alias("n_values"), F.sum("count").alias("n_rows")).where("n_values > 1")


def fd_violating_pairs(df: DataFrame, determinant: list[str], dependent: str) -> DataFrame:
    """Number of ordered pairs that agree on the determinant and not on the dependent: square of a group less its values' squares."""
    values = df.groupBy(*determinant, dependent).count()
    groups = values.groupBy(*determinant).agg(F.sum("count").alias("n"), F.sum(F.col("count") * F.col("count")).alias("same"))
    return groups.agg(F.coalesce(F.sum(F.col("n") * F.col("n") - F.col("same")), F.lit(0)).alias("pairs"))


def od_breaks(df: DataFrame, partition: list[str], by: str, value: str) -> DataFrame:
    """Rows whose value is less than one before them in the order of `by`, within groups: running maximum, no pairs.

    The groups bound what a task sorts; without any, use discovery's blocks."""
    if not partition:
        raise ValueError("an order dependency over the whole table has no group to sort in; use delta_evidence")
    before = Window.partitionBy(*partition).orderBy(by).rangeBetween(Window.unboundedPreceding, -1)
    return df.withColumn("most_before", F.max(value).over(before)).where(F.col(value) < F.col("most_before"))


def exact_selectivity(df: DataFrame, column: str, ordered: bool = True) -> DataFrame:
    """op, selectivity of same-attribute predicates over all ordered pairs, from group sizes and running sums."""
    sizes = df.groupBy(column).count()
    totals = sizes.agg(F.sum("count").alias("n"), F.sum(F.col("count") * F.col("count")).alias("squares"))
    n, same = F.col("n").cast("double"), F.col("squares") - F.col("n")
    pairs = n * (n - 1)
    equal = same / pairs
    less = (pairs - same) / 2 / pairs
    shares = [("=", equal), ("!=", 1 - equal)] + ([("<", less), ("<=", less + equal), (">", less), (">=", less + equal)] if ordered else [])
    return totals.select(F.explode(F.array(*(F.struct(F.lit(op).alias("op"), s.alias("selectivity")) for op, s in shares))).alias("x")).select("x.*")


def approximate_dcs(space, weighted: list[tuple[int, int]], epsilon: float, most: int = 3) -> list[tuple[int, float]]:
    """Constraints of at most `most` predicates that hold but for a share epsilon of all ordered pairs, minimal by predicates.

    weighted: full evidence with counters."""
    from dcmine.functions.logic import satisfiable

    total = sum(n for _, n in weighted) or 1
    found: list[tuple[int, float]] = []
    level = [1 << i for i in range(len(space.predicates))]
    for _ in range(most):
        deeper = set()
        for m in level:
            if any(f & ~m == 0 for f, _ in found) or not satisfiable(space, m):
                continue
            share = sum(n for e, n in weighted if m & ~e == 0) / total
            if share <= epsilon:
                found.append((m, share))
            else:
                deeper |= {m | 1 << j for j in range(m.bit_length(), len(space.predicates))}
        level = sorted(deeper)
    return found
