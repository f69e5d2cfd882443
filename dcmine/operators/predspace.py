"""Which predicates to look at: by type, by shared values and by magnitude."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, functions as F, types as T

from dcmine.functions.model import Group, PredicateSpace

_NUMBERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType)
_ORDERED = (*_NUMBERS, T.DateType, T.TimestampType, T.TimestampNTZType, T.DayTimeIntervalType, T.YearMonthIntervalType)


def is_ordered(kind: T.DataType, string_order: bool = False) -> bool:
    return isinstance(kind, _ORDERED) or string_order and isinstance(kind, T.StringType)


def same_attribute_predicates(schema: T.StructType, string_order: bool = False, textual: tuple[str, ...] = ()) -> list[Group]:
    """Six operators for ordered types, two for the others; textual: columns to be taken as unordered."""
    for f in schema:
        if isinstance(f.dataType, (T.MapType, T.StructType)):
            raise TypeError(f"{f.name}: {f.dataType.simpleString()} isn't comparable; flatten it first (prepare)")
    return [Group(f.name, f.name, is_ordered(f.dataType, string_order) and f.name not in textual) for f in schema]


def prepare(df: DataFrame) -> DataFrame:
    """Structs to columns; maps are refused."""
    out: list[Column] = []
    for f in df.schema:
        if isinstance(f.dataType, T.MapType):
            raise TypeError(f"{f.name}: maps can't be compared")
        if isinstance(f.dataType, T.StructType):
            out += [F.col(f.name)[g.name].alias(f"{f.name}_{g.name}") for g in f.dataType]
        else:
            out.append(F.col(f.name))
    return df.select(*out)


def _comparable(df: DataFrame, string_order: bool, textual: tuple[str, ...]) -> dict[str, list[str]]:
    """Columns by the class of types they may be compared in."""
    out: dict[str, list[str]] = {}
    for f in df.schema:
        kind = "number" if isinstance(f.dataType, _NUMBERS) else f.dataType.simpleString()
        out.setdefault(kind, []).append(f.name)
    return out


def shared_value_ratio(df: DataFrame, columns: list[str]) -> DataFrame:
    """a, b, ratio of values that columns share: common distinct values over the smaller number of distinct values. Nulls don't count.

    Numbers of different types are compared as in discovery: integers as such, others as doubles."""
    kinds = [df.schema[c].dataType for c in columns]
    if all(isinstance(k, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)) for k in kinds):
        shared = "bigint"
    else:
        shared = "double" if all(isinstance(k, _NUMBERS) for k in kinds) else "string"
    pairs = F.explode(F.array(*(F.struct(F.lit(c).alias("column"), F.col(c).cast(shared).alias("value")) for c in columns)))
    values = df.select(pairs.alias("x")).select("x.*").where("value IS NOT NULL").distinct()
    sizes = values.groupBy("column").count()
    held = values.groupBy("value").agg(F.collect_set("column").alias("held"))  # as many entries as columns at most
    both = held.where(F.size("held") > 1).select(F.explode("held").alias("a"), "held").select("a", F.explode("held").alias("b")).where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("common"))
    all_pairs = sizes.select(F.col("column").alias("a"), F.col("count").alias("n_a")).join(sizes.select(F.col("column").alias("b"), F.col("count").alias("n_b")), F.col("a") < F.col("b"))
    return all_pairs.join(both, ["a", "b"], "left").select("a", "b", (F.coalesce("common", F.lit(0)) / F.least("n_a", "n_b")).alias("ratio"))


def same_magnitude(df: DataFrame, columns: list[str]) -> DataFrame:
    """a, b, similar: whether the logarithms of the columns' means differ by less than one. Means of other signs or zero are not similar."""
    means = df.agg(*(F.avg(F.col(c).cast("double")).alias(c) for c in columns))
    rows = means.select(F.explode(F.array(*(F.struct(F.lit(c).alias("column"), F.col(c).alias("mean")) for c in columns))).alias("x")).select("x.*")
    a, b = rows.toDF("a", "m_a"), rows.toDF("b", "m_b")
    close = (F.col("m_a") * F.col("m_b") > 0) & (F.abs(F.log10(F.abs("m_a")) - F.log10(F.abs("m_b"))) < 1)
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", F.coalesce(close, F.lit(False)).alias("similar"))


def cross_attribute_groups(df: DataFrame, mode: str = "restricted", min_share: float = 0.2, string_order: bool = False, textual: tuple[str, ...] = (), orientation: str = "one") -> list[Group]:
    """Equalities of two attributes within a row and across rows if they share values; order across rows if, furthermore, their
    means are alike. full: for all comparable pairs, order within rows too. One orientation by default."""
    out: list[Group] = []
    for kind, columns in _comparable(df, string_order, textual).items():
        if len(columns) < 2:
            continue
        pairs = list(combinations(columns, 2))
        if mode == "full":
            share, alike = dict.fromkeys(pairs, True), dict.fromkeys(pairs, True)
        else:
            place = {c: i for i, c in enumerate(columns)}
            ordered = lambda a, b: (a, b) if place[a] < place[b] else (b, a)
            share = {ordered(r["a"], r["b"]): r["ratio"] >= min_share for r in shared_value_ratio(df, columns).collect()}
            alike = {ordered(r["a"], r["b"]): r["similar"] for r in same_magnitude(df, columns).collect()} if kind == "number" else {}
        for a, b in pairs:
            if not share.get((a, b)):
                continue
            can = all(is_ordered(df.schema[c].dataType, string_order) and c not in textual for c in (a, b))
            order = can and bool(alike.get((a, b)))
            out.append(Group(a, b, order and mode == "full", single=True))
            out.append(Group(a, b, order))
            if orientation == "both":
                out.append(Group(b, a, order))
    return out


def build_predicate_space(
    df: DataFrame, mode: str = "same_only", string_order: bool = False, textual: tuple[str, ...] = (), include: tuple[Group, ...] = (), exclude: tuple[str, ...] = (), orientation: str = "one", min_share: float = 0.2
) -> PredicateSpace:
    """mode: same_only, restricted, full or explicit (`include` alone). exclude: columns to leave out."""
    df = df.drop(*exclude)
    groups: list[Group] = []
    if mode != "explicit":
        groups += same_attribute_predicates(df.schema, string_order, textual)
    if mode in ("restricted", "full"):
        groups += cross_attribute_groups(df, mode, min_share, string_order, textual, orientation)
    groups += [g for g in include if g not in groups]
    return PredicateSpace(tuple(groups))
