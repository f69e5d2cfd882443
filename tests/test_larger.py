"""Queries on tables that have many rows of the same values, and on mixed types."""

import glob
import os
import time

import duckdb
import pytest

from dcmine import surface, workloads
from dcmine.operators.encode import encode_table
from dcmine.operators.evidence import EvidenceSet
from dcmine.operators.predspace import shared_value_ratio
from dcmine.operators.sampling import sample_evidence
from dcmine.operators.validate import check_dc
from dcmine.plans import discover
from dcmine.plans.completion import CompletionConfig, _family, _unbroken, delta_evidence
from dcmine.plans.discover import SicConfig, discover_apc, discover_sic, equality_space
from dcmine.plans.tree import Ranking, plan_steps
from test_queries import SF, rows


@pytest.mark.parametrize("dc, pairs, left", [("t.v < u.v", 190 * 20_000**2, 380_000), ("t.v <= u.v", 400_000 * 399_999 - 190 * 20_000**2, 400_000), ("t.v = u.v & t.id < u.id", 0, 0)])
def test_checks_join_values(spark, dc, pairs, left):
    df = spark.range(400_000 if pairs else 20).selectExpr("id", "id % 20 AS v")
    assert tuple(check_dc(df, dc, "id").first()) == (pairs, left)


def test_checks_count_nulls_and_no_row_with_itself(spark):
    df = spark.createDataFrame([(1, None), (2, None), (3, 5), (4, 7)], "id int, v int")
    assert tuple(check_dc(df, "t.v = u.v", "id").first()) == (2, 2)
    assert tuple(check_dc(df, "t.v < u.v", "id").first()) == (5, 3)


def folder(tmp_path, **changed):
    """A copy of the smallest tables with other rows for some, and a DuckDB connection to it."""
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        name = os.path.basename(f)
        con.execute(f"COPY ({changed.get(name[:-8], 'SELECT * FROM given').replace('given', repr(f))}) TO '{tmp_path}/{name}' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {name[:-8]} AS SELECT * FROM '{tmp_path}/{name}'")
    return con


def test_theta_join_of_many_rows(spark, tmp_path):
    """160,000 parts: 1.2e10 pairs."""
    con = folder(tmp_path, part="SELECT g.* REPLACE (p_partkey + c * 1000000 AS p_partkey) FROM given g, range(800) x(c)")
    few = con.sql(f"SELECT t.p_brand AS brand, count(*) * 640000 AS n FROM '{SF}/part.parquet' t JOIN '{SF}/part.parquet' u ON t.p_size < u.p_size AND t.p_brand <> u.p_brand GROUP BY 1").df()
    began = time.monotonic()
    mine = surface.queries()["join_theta_part"](spark, str(tmp_path)).toPandas()
    assert rows(mine) == rows(few) and time.monotonic() - began < 60


def test_numbers_of_different_types_share_values(spark):
    df = spark.createDataFrame([(1, 1.0, 3), (2, 2.0, 4), (3, 2.5, 5)], "a int, b double, c bigint")
    found = {(r["a"], r["b"]): round(r["ratio"], 3) for r in shared_value_ratio(df, ["a", "b", "c"]).collect()}
    assert found == {("a", "b"): 0.667, ("a", "c"): 0.333, ("b", "c"): 0.0}


def test_restricted_space_equals_its_twin_where_doubles_are_whole(spark, tmp_path):
    con = folder(tmp_path, customer="SELECT g.* REPLACE (CAST(c_custkey % 7 AS DOUBLE) AS c_acctbal) FROM given g")
    name = "space_restricted_orders_wide"
    mine = workloads.queries()[name](spark, str(tmp_path)).toPandas()
    assert rows(mine) == rows(con.sql(workloads.oracle_sql()[name]).df())


def test_hot_families_leave_out_what_values_settle(spark):
    """g determines h but for one row of 3,000, and k wholly: of the hot buckets of g only the broken constraint's rows are copied."""
    df = spark.range(3_000).selectExpr("id", "id % 2 AS g", "CASE WHEN id = 17 THEN 9 ELSE id % 2 END AS h", "id % 2 * 3 AS k", "id % 40 AS v")
    space = equality_space(df.columns)
    enc = encode_table(df, space)
    config = CompletionConfig(local_rows=100, bucket_rows=200)
    holds, breaks, of_many, twins = (space.mask(*x) for x in (("t.g = u.g", "t.k != u.k"), ("t.g = u.g", "t.h != u.h"), ("t.g = u.g", "t.id = u.id"), ("t.g = u.g", "t.v = u.v")))
    plan = lambda *dcs: plan_steps(space, list(dcs), sample_evidence(enc, k=1, focused=False).evidence, Ranking())
    assert _unbroken(enc, plan(holds, breaks, of_many, twins), config) == {holds}
    assert _family(enc, "g", "g", plan(holds), config) is None and _family(enc, "g", "g", plan(holds, breaks), config) is not None
    found = delta_evidence(enc, [holds, breaks, of_many, twins], EvidenceSet(space), config)
    assert found.violated == {breaks, twins}
    assert discover_sic(df, space, SicConfig(k=1, focused_max_runs=0, check=config)).masks == discover_apc(df, space).masks


def test_witness_rounds_settle_on_a_part_and_look_once_at_what_holds(spark, monkeypatch):
    """900 rows, of which one breaks what the part of 100 may show: the whole table is still gone over, and held constraints only once."""
    df = spark.range(900).selectExpr("id", "id % 30 AS v", "CASE WHEN id = 444 THEN 77 ELSE id % 30 % 4 END AS w", "id % 7 AS x")
    seen = []

    def counted(enc, masks, evidence, check, known=frozenset()):
        found = delta_evidence(enc, masks, evidence, check, known)
        assert not known & found.violated and not known & found.held
        seen.append((enc.n, len(known)))
        return found

    monkeypatch.setattr(discover, "delta_evidence", counted)
    config = SicConfig(k=1, focused_max_runs=0, completion="witness", witnesses=2, sample_rows=60, shard_rows=100)
    assert discover_sic(df, config=config).masks == discover_apc(df).masks
    sizes = [n for n, _ in seen]
    assert sizes[0] == 100 and sizes[-1] == 900 and sizes == sorted(sizes) and max(known for _, known in seen) > 0
