"""Registered queries against their DuckDB twins on the smallest tables."""

import glob
import os

import duckdb
import pandas as pd
import pytest

from dcmine import experiments, surface, twins, workloads
from dcmine.streaming import queries as streams

SF = "/root/testdata/sf0.001"
TWINS = {**workloads.oracle_sql(), **surface.oracle_sql(), **streams.oracle_sql(), **experiments.oracle_sql()}
QUERIES = {**workloads.queries(), **surface.queries(), **streams.queries(), **experiments.queries()}
#: All of the relational surface, and of the others one of each sort.
CHOSEN = [
    *surface.oracle_sql(), "sic_supplier_wide", "apc_nt_customer", "evidence_conversations", "lattice_supplier", "completed_recall_part", "selectivity_every_partner_supplier", "fds_customer_wide",
    "position_index_part", "orders34", "space_restricted_orders_wide", "space_full_customer", "hourly82_size2", "maximal_agree_sets_customer_wide", "approximate_supplier_wide",
    "sink_json_constraints_customer", "sink_table_orders", "exp_inverters_customer",
    "stream_tumbling_counts", "stream_sessions", "stream_totals_update", "stream_late_rows", "stream_fd_conflicts", "stream_interval_join", "stream_discovery",
]


def plain(v):
    if isinstance(v, (list, tuple)) or not pd.isna(v):
        return f"{float(v):.9g}" if isinstance(v, (int, float)) or type(v).__name__ in ("Decimal", "int64", "int32", "float64") else str(v)
    return "NULL"


def rows(frame):
    return sorted(tuple(plain(v) for v in r) for r in frame[sorted(frame.columns)].astype(object).itertuples(index=False))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM read_parquet('{f}')")
    return con


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_twin(spark, duck, name):
    mine, twin = QUERIES[name](spark, SF).toPandas(), duck.sql(TWINS[name]).df()
    assert sorted(mine.columns) == sorted(twin.columns)
    assert rows(mine) == rows(twin)


def test_lineitem_with_50_predicates_equals_its_twin(spark, duck):
    """The twin compares all pairs, which only the smallest table allows; constraints of up to three predicates."""
    w = workloads.WORKLOADS["lineitem11"]
    mine, twin = QUERIES["lineitem50_size3"](spark, SF).toPandas(), duck.sql(twins.constraints_sql(w.space(), w.sql, 3)).df()
    assert len(w.space().predicates) == 50 and rows(mine) == rows(twin)


def test_parallel_and_limited_cover_search(spark):
    from dcmine.plans.discover import discover_apc

    w = workloads.WORKLOADS["supplier"]
    df = w.frame(spark, SF)
    assert discover_apc(df, w.space(), tasks=3).masks == discover_apc(df, w.space()).masks
    with pytest.raises(TimeoutError):
        discover_apc(df, w.space(), max_seconds=-1)


def test_a_monitor_goes_on_after_a_restart(spark):
    from dcmine.functions.model import Group, PredicateSpace
    from dcmine.plans.discover import discover_apc
    from dcmine.sources.shared import fresh_path
    from dcmine.streaming.monitor import DiscoveryMonitor

    space = PredicateSpace((Group("event_id", "event_id", True), Group("user_id", "user_id", True), Group("event_type", "event_type", False)))
    events = spark.read.parquet(f"{SF}/events.parquet").where("event_id < 90")
    path = fresh_path(spark, "monitor-test")
    first = DiscoveryMonitor(space, "event_id", path)
    first.update(events.where("event_id < 40"), 0)
    first.update(events.where("event_id BETWEEN 40 AND 60"), 1)
    again = DiscoveryMonitor(space, "event_id", path)
    again.update(events.where("event_id BETWEEN 40 AND 60"), 1)
    assert again.constraints == first.constraints
    again.update(events.where("event_id > 60"), 2)
    assert again.constraints == discover_apc(events, space, search="invert").masks


def test_workers_need_no_copy_of_the_package(tmp_path):
    """Started in another folder, with the package on the driver's path alone."""
    import subprocess
    import sys
    from pathlib import Path

    root = str(Path(__file__).resolve().parents[1])
    code = f"""
import sys
sys.path.insert(0, {root!r})
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
import __spark_entry__ as e
for name in ("sic_parallel_part", "stream_fd_conflicts"):
    assert e.queries()[name](spark, {SF!r}).count() > 0, name
"""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=600)
    assert done.returncode == 0, done.stderr[-2000:]


def test_every_twin_has_a_query():
    assert set(TWINS) <= set(QUERIES)


def test_key_conflicts_keep_first_value_only(spark):
    got = streams.stream_fd_conflicts(spark, SF).toPandas()
    assert (got["first"] != got["found"]).all()
    assert got.groupby("key")["first"].nunique().max() == 1
