"""Constraints from SQL: a table function that parses their text, names of masks, and generated violation queries."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, SparkSession, functions as F

from dcmine.functions.model import PredicateSpace, parse_dc


class DcParse:
    """dc_parse(text): a row for each predicate."""

    def eval(self, text: str) -> Iterator[tuple[str, str, str]]:
        for a, x, op, b, y in parse_dc(text):
            yield f"{a}.{x}", op, f"{b}.{y}"


def register(spark: SparkSession) -> None:
    spark.udtf.register("dc_parse", F.udtf(DcParse, returnType="left_operand string, op string, right_operand string"))


def mask_text(space: PredicateSpace, mask: Column) -> Column:
    """Text of a constraint from its mask in hexadecimal."""

    @F.pandas_udf("string")
    def text(masks: pd.Series) -> pd.Series:
        return masks.map(lambda m: space.text(int(m, 16)))

    return text(mask)


def violation_sql(table: str, id_column: str, dc_text: str) -> str:
    """A query for the ids of violating ordered pairs. Catalyst finds the join keys in it."""
    terms = [f"t.{id_column} <> u.{id_column}"]
    for a, x, op, b, y in parse_dc(dc_text):
        left, right = f"{a}.{x}", f"{b}.{y}"
        terms.append(f"{left} <=> {right}" if op == "=" else f"NOT ({left} <=> {right})" if op == "!=" else f"{left} {op} {right}")
    return f"SELECT t.{id_column} AS t, u.{id_column} AS u FROM {table} t JOIN {table} u ON {' AND '.join(terms)}"
