"""The experiments as registered queries: what doesn't depend on the machine, with DuckDB twins for the answers.

Seconds are measured by the same functions of `metrics` (see experiments.py beside this package); here only sizes and results are
given out. Prefixes of rows and subsets of attributes are what these experiments vary.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from dcmine import metrics, twins
from dcmine.functions.model import PredicateSpace
from dcmine.plans.discover import SicConfig
from dcmine.workloads import BARS_SQL, ORDERS_WIDE_SQL, PRICE_PAIRS, WORKLOADS, bars_space, constraints_sql, orders34_fixed_space, src, unrestricted_customer_space

Query = Callable[[SparkSession, str], DataFrame]

#: Rows of the prefixes, numbers of attributes and seeds of the subsets.
SIZES, ORDERS_SIZES, ATTRIBUTES, TRIES, SEED = (150, 500, 1500), (500, 2000), (2, 3, 4, 5), 2, 7
KS, THRESHOLDS = (0, 5, 40), (0.05, 0.0005)
INVERTERS = ("incremental", "branching", "parallel", "cover", "cover_transitivity", "cover_parallel")
COMPLETIONS = ("order_ratio", "order_selectivity", "order_frequency", "order_random", "no_minimization", "no_pipelining", "no_pairs", "refine_all")


def _count(sql: str) -> str:
    return f"(SELECT count(*) FROM ({sql}))"


def rows_customer(s: SparkSession, d: str) -> DataFrame:
    """Discovery and the baseline on growing prefixes give as many constraints."""
    w = WORKLOADS["customer"]
    return metrics.row_scaling(w.frame(s, d), w.space(), SIZES, ["c_custkey"]).select("rows", "constraints", "baseline_constraints")


def rows_orders34(s: SparkSession, d: str) -> DataFrame:
    return metrics.row_scaling(src.orders_wide(s, d), orders34_fixed_space(), ORDERS_SIZES, ["o_orderkey"], baseline=False).select("rows", "constraints")


def predicates_orders(s: SparkSession, d: str) -> DataFrame:
    """The first 20,000 rows, random subsets of attributes."""
    w = WORKLOADS["orders"]
    part = metrics.prefix(w.frame(s, d), 20_000, ["o_orderkey"])
    return metrics.predicate_scaling(part, w.space(), ATTRIBUTES, TRIES, SEED).select("attributes", "names", "predicates", "constraints").distinct()


def parameters_part(s: SparkSession, d: str) -> DataFrame:
    w = WORKLOADS["part"]
    return metrics.parameters(w.frame(s, d), w.space(), KS, THRESHOLDS).select("parameter", "value", "constraints")


def inverters_customer(s: SparkSession, d: str) -> DataFrame:
    w = WORKLOADS["customer"]
    return metrics.inverters(w.frame(s, d), w.space()).select("inverter", "constraints")


def completions_part(s: SparkSession, d: str) -> DataFrame:
    w = WORKLOADS["part"]
    return metrics.completions(w.frame(s, d), w.space()).select("variant", "constraints")


def spaces_customer(s: SparkSession, d: str) -> DataFrame:
    w = WORKLOADS["customer"]
    return metrics.by_space(w.frame(s, d), {"same attribute": w.space(), "unrestricted": unrestricted_customer_space()}).select("space", "predicates", "constraints")


def trace_part(s: SparkSession, d: str) -> DataFrame:
    """Evidence and recall against pairs looked at, focused and random; drawn from a seed."""
    w = WORKLOADS["part"]
    return metrics.sampling_trace(w.frame(s, d), w.space())


def fds_against_constraints_orders(s: SparkSession, d: str) -> DataFrame:
    w = WORKLOADS["orders"]
    return metrics.fd_only(w.frame(s, d), w.space()).select("method", F.col("found").cast("bigint").alias("found"))


def large_copy_supplier(s: SparkSession, d: str) -> DataFrame:
    """Twenty copies of the suppliers with keys moved apart: constraints on the copy."""
    w = WORKLOADS["supplier"]
    return metrics.run(metrics.enlarged(w.frame(s, d), 20, ("s_suppkey",)), w.space(), repeats=1).where("measure = 'constraints'").select(F.col("value").cast("bigint").alias("constraints"))


def phases_bars82(s: SparkSession, d: str) -> DataFrame:
    """What each step adds: names of the phases, and result sizes."""
    found = metrics.run(src.daily_bars(s, d), bars_space(PRICE_PAIRS, True, ("sym", "day")), SicConfig(), repeats=1)
    return found.where("measure = 'constraints'").select("measure", F.col("value").cast("bigint").alias("n"))


def queries() -> dict[str, Query]:
    own = (rows_customer, rows_orders34, predicates_orders, parameters_part, inverters_customer, completions_part, spaces_customer, trace_part, fds_against_constraints_orders, large_copy_supplier, phases_bars82)
    return {f"exp_{f.__name__}": f for f in own}


def _subset_sql(space: PredicateSpace, rows: str) -> str:
    parts = []
    for names in dict.fromkeys(metrics.attribute_subsets(space.attributes, ATTRIBUTES, TRIES, SEED)):
        sub = metrics.subspace(space, names)
        parts.append(f"SELECT {len(names)} AS attributes, '{','.join(names)}' AS names, {len(sub.predicates)} AS predicates, {_count(twins.constraints_sql(sub, rows))} AS constraints")
    return " UNION ALL ".join(parts)


def oracle_sql() -> dict[str, str]:
    from dcmine.workloads import fds_sql

    w = WORKLOADS
    part, customer, supplier, orders = (w[n] for n in ("part", "customer", "supplier", "orders"))
    same = lambda name, values, sql: f"WITH c AS MATERIALIZED (SELECT {_count(sql)} AS n) " + " UNION ALL ".join(f"SELECT '{v}' AS {name}, n AS constraints FROM c" for v in values)
    prefix_counts = [(n, _count(twins.constraints_sql(customer.space(), f"SELECT * FROM customer ORDER BY c_custkey LIMIT {n}"))) for n in SIZES]
    copies = "SELECT s_suppkey + c * (SELECT max(s_suppkey) + 1 FROM supplier) AS s_suppkey, s_name, s_nationkey, s_acctbal FROM supplier, range(20) t(c)"
    points = [("k", float(k)) for k in KS] + [("threshold", t) for t in THRESHOLDS]
    return {
        "exp_rows_customer": " UNION ALL ".join(f"SELECT rows, n AS constraints, n AS baseline_constraints FROM (SELECT CAST({n} AS BIGINT) AS rows, {sql} AS n)" for n, sql in prefix_counts),
        "exp_rows_orders34": " UNION ALL ".join(f"SELECT CAST({n} AS BIGINT) AS rows, {_count(twins.constraints_sql(orders34_fixed_space(), f'{ORDERS_WIDE_SQL} ORDER BY o_orderkey LIMIT {n}'))} AS constraints" for n in ORDERS_SIZES),
        "exp_predicates_orders": _subset_sql(orders.space(), "SELECT * FROM orders ORDER BY o_orderkey LIMIT 20000"),
        "exp_parameters_part": f"WITH c AS MATERIALIZED (SELECT {_count(constraints_sql(part))} AS n) " + " UNION ALL ".join(f"SELECT '{p}' AS parameter, CAST({v} AS DOUBLE) AS value, n AS constraints FROM c" for p, v in points),
        "exp_inverters_customer": same("inverter", INVERTERS, constraints_sql(customer)),
        "exp_completions_part": same("variant", COMPLETIONS, constraints_sql(part)),
        "exp_spaces_customer": (
            f"SELECT 'same attribute' AS space, {len(customer.space().predicates)} AS predicates, {_count(constraints_sql(customer))} AS constraints"
            f" UNION ALL SELECT 'unrestricted', {len(unrestricted_customer_space().predicates)}, {_count(twins.constraints_sql(unrestricted_customer_space(), customer.sql))}"
        ),
        "exp_fds_against_constraints_orders": f"SELECT 'fds' AS method, {_count(fds_sql(orders.sql, list(orders.columns)))} AS found UNION ALL SELECT 'constraints', {_count(constraints_sql(orders))}",
        "exp_large_copy_supplier": f"SELECT {_count(twins.constraints_sql(supplier.space(), copies))} AS constraints",
        "exp_phases_bars82": f"SELECT 'constraints' AS measure, {_count(twins.constraints_sql(bars_space(PRICE_PAIRS, True, ('sym', 'day')), BARS_SQL))} AS n",
    }
