"""Rows with ids and numeric codes: what all comparisons run on.

Ids run from 0 in the order of a hash of the row, so that neighbours are random partners and retried tasks agree. Integers,
dates, times and short decimals are their own codes, doubles stay doubles (NaN equals itself and is largest, as in Spark);
strings, booleans, arrays, columns with nulls and columns compared with such ones get dense ranks from a dictionary, null
being an ordinary value that sorts first. Cross-compared columns share a dictionary.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, functions as F, types as T

from dcmine.functions.model import PredicateSpace
from dcmine.sources.shared import written

#: Dictionaries up to this size are broadcast; larger ones are joined by shuffle.
BROADCAST_VALUES = 200_000


@dataclass
class Encoded:
    """rows(rid, c0, c1, ...): written table; columns: attribute -> code column; n: number of rows."""

    rows: DataFrame
    columns: dict[str, str]
    n: int
    space: PredicateSpace

    def code(self, attribute: str) -> str:
        return self.columns[attribute]


def with_positions(df: DataFrame, name: str = "rid") -> DataFrame:
    """Consecutive numbers from 0 in the order in which a written or sorted df's partitions come, by partition offsets."""
    marked = written(df.withColumn("__at", F.monotonically_increasing_id()), "marked")
    part, within = F.shiftrightunsigned("__at", 33), F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = marked.groupBy(part.alias("part")).count().orderBy("part").collect()  # one row per partition
    offsets, total = [], 0
    for r in sizes:
        offsets += [F.lit(r["part"]).cast("bigint"), F.lit(total).cast("bigint")]
        total += r["count"]
    place = F.element_at(F.create_map(*offsets), part) if offsets else F.lit(0).cast("bigint")
    return marked.withColumn(name, place + within).drop("__at")


def _domains(space: PredicateSpace) -> list[list[str]]:
    """Attributes that are compared, directly or by way of others."""
    root = {a: a for a in space.attributes}

    def find(a: str) -> str:
        while root[a] != a:
            a = root[a]
        return a

    for g in space.groups:
        root[find(g.right)] = find(g.left)
    out: dict[str, list[str]] = {}
    for a in space.attributes:
        out.setdefault(find(a), []).append(a)
    return list(out.values())


def _direct(c: str, kind: T.DataType) -> Column | None:
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return F.col(c).cast("bigint")
    if isinstance(kind, T.DateType):
        return F.unix_date(c).cast("bigint")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(c)
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return F.col(c).cast("double") + F.lit(0.0)
    return None


def dictionary(df: DataFrame, columns: list[str]) -> DataFrame:
    """value, code over all the columns' distinct values: dense ranks in order, null first."""
    values = df.select(F.explode(F.array(*(F.col(c) for c in columns))).alias("value")) if len(columns) > 1 else df.select(F.col(columns[0]).alias("value"))
    distinct = values.distinct()
    n = distinct.sparkSession.conf.get("spark.sql.shuffle.partitions")
    ordered = distinct.repartitionByRange(int(n), F.col("value").asc_nulls_first()).sortWithinPartitions(F.col("value").asc_nulls_first())
    return with_positions(ordered, "code")


def encode_table(df: DataFrame, space: PredicateSpace, null_policy: str = "value") -> Encoded:
    names = list(space.attributes)
    base = df.select(*names)
    if null_policy == "drop":
        base = base.dropna()
    elif null_policy != "value":
        raise ValueError("null_policy is value or drop")
    n_parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    numbered = base.withColumn("__h", F.xxhash64(*names))
    numbered = with_positions(numbered.repartitionByRange(n_parts, "__h").sortWithinPartitions("__h", *[F.col(c) for c in names if not isinstance(base.schema[c].dataType, T.MapType)]).drop("__h"))
    counts = numbered.agg(F.count(F.lit(1)).alias("n"), *(F.count(F.when(F.col(c).isNull(), 1)).alias(f"n{i}") for i, c in enumerate(names))).first()
    columns = {a: f"c{i}" for i, a in enumerate(names)}
    rows, direct = numbered, {}
    for own in _domains(space):
        made = {c: _direct(c, base.schema[c].dataType) for c in own}
        whole = len({base.schema[c].dataType.simpleString() for c in own}) == 1 or all(isinstance(base.schema[c].dataType, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)) for c in own)
        numeric = all(isinstance(base.schema[c].dataType, T.NumericType) for c in own)
        if any(m is None for m in made.values()) or any(counts[f"n{names.index(c)}"] for c in own) or not (whole or numeric):
            if not whole and numeric:
                for c in own:
                    rows = rows.withColumn(c, F.col(c).cast("double"))
            known = written(dictionary(rows, own), "dictionary")
            small = known.count() <= BROADCAST_VALUES
            for c in own:
                side = known.select(F.col("value").alias("__v"), F.col("code").alias(f"__{columns[c]}"))
                rows = rows.join(F.broadcast(side) if small else side, F.col(c).eqNullSafe(F.col("__v")), "left").drop("__v")
                direct[c] = F.col(f"__{columns[c]}").cast("bigint")
        else:
            for c in own:
                direct[c] = made[c].cast("double") if not whole else made[c]
    encoded = rows.select("rid", *(direct[a].alias(columns[a]) for a in names))
    return Encoded(written(encoded, "encoded"), columns, counts["n"], space)


def position_index(df: DataFrame, column: str, rid: str = "rid") -> DataFrame:
    """rid, pos, start, size: where a row stands in the column's order, and its group of equal values (null first)."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = df.select(F.col(rid), F.col(column).alias("__c")).repartitionByRange(n, F.col("__c").asc_nulls_first(), rid).sortWithinPartitions(F.col("__c").asc_nulls_first(), rid)
    placed = written(with_positions(ordered, "pos"), "positions")
    groups = placed.groupBy("__c").agg(F.min("pos").alias("start"), F.count(F.lit(1)).alias("size"))
    return placed.join(groups, placed["__c"].eqNullSafe(groups["__c"])).select(rid, "pos", "start", "size")
