"""Evidence of all pairs by counting: against all pairs made, and queries on tables with more pairs than are made."""

import os
import random
from collections import Counter

import duckdb
import numpy as np
import pytest

from dcmine import experiments, workloads
from dcmine.functions.model import Group, PredicateSpace
from dcmine.operators.counting import PairCounter, counted_evidence, exactly
from dcmine.operators.encode import encode_table
from dcmine.operators.evidence import all_pairs_evidence
from test_queries import rows

TABLES = "/root/testdata/sf0.1"
#: Tables of 22,400 rows: 5.02e8 ordered pairs.
LARGE = 22_400
#: Queries that need the evidence of all pairs.
ALL_PAIRS = [
    "apc_nt_part", "approximate_part", "delta_theorem_customer", "evidence_conversations", "evidence_part", "exp_trace_part",
    "invert_branching_customer", "invert_incremental_customer", "maximal_agree_sets_customer_wide", "sampling_recall_part",
    "apc_customer", "apc_nt_customer", "completed_recall_part", "evidence_customer", "exp_inverters_customer",
    "invert_continued_customer", "invert_parallel_customer", "invert_cover_customer", "selectivity_all_pairs_part",
    "sic_naive_completion_part",
]


@pytest.mark.parametrize("seed", range(12))
def test_counts_equal_all_pairs(seed):
    draw = np.random.default_rng(seed)
    n, equal, ordered = int(draw.integers(2, 40)), int(draw.integers(0, 4)), int(draw.integers(1, 4))
    ranks = lambda: np.unique(draw.integers(0, int(draw.integers(1, 30)), n), return_inverse=True)[1].astype(np.int32)
    e, o = [ranks() for _ in range(equal)], [ranks() for _ in range(ordered)]
    counter = PairCounter(e, o)
    for item in counter.items(20):
        counter.count(item)
    want = Counter((sum(1 << k for k, x in enumerate(e) if x[i] == x[j]), tuple(int(1 + np.sign(x[i] - x[j])) for x in o)) for i in range(n) for j in range(n) if i != j)
    assert exactly(counter.found, equal) == want


def test_counted_evidence_equals_made_pairs(spark):
    """Nulls, NaN, ties, repeated rows, a constant, columns that group alike and an attribute in two groups."""
    draw = random.Random(5)
    own = [(draw.choice([None, 1, 2, 3]), draw.choice([1.5, float("nan"), -0.0, 0.0]), draw.choice(["x", "y", None]), 7, draw.randint(1, 3)) for _ in range(60)]
    df = spark.createDataFrame([(*r, f"n{r[4]}", r[4] * 10) for r in own + own[:4]], "a int, f double, s string, k int, b int, name string, again int")
    space = PredicateSpace((*(Group(c, c, c in "afkb") for c in df.columns), Group("a", "a", False)))
    enc = encode_table(df, space)
    assert counted_evidence(enc) == all_pairs_evidence(enc).counts


def test_pairs_over_the_guard_are_still_refused_where_they_must_be_made(spark):
    df = spark.createDataFrame([(1, 2), (2, 1), (3, 3)], "a int, b int")
    with pytest.raises(ValueError):
        all_pairs_evidence(encode_table(df, PredicateSpace((Group("a", "b", True),))), max_pairs=0)


@pytest.fixture(scope="module")
def large(tmp_path_factory):
    """The folder of copies with keys moved apart, and a function that runs a twin on them once."""
    path, con, known = str(tmp_path_factory.mktemp("large")), duckdb.connect(), {}
    for name, key in (("customer", "c_custkey"), ("part", "p_partkey"), ("conversations", "conv_id")):
        copies = f"SELECT t.* REPLACE (CAST({key} + c * (SELECT max({key}) + 1 FROM '{TABLES}/{name}.parquet') AS BIGINT) AS {key}) FROM '{TABLES}/{name}.parquet' t, range(5) x(c)"
        con.execute(f"COPY (SELECT * FROM ({copies}) ORDER BY ALL LIMIT {LARGE}) TO '{path}/{name}.parquet' (FORMAT parquet)")
    for name in ("nation", "region"):
        con.execute(f"COPY (SELECT * FROM '{TABLES}/{name}.parquet') TO '{path}/{name}.parquet' (FORMAT parquet)")
    for f in os.listdir(path):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{path}/{f}'")

    def twin(sql):
        if sql not in known:
            known[sql] = con.sql(sql).df()
        return known[sql]

    return path, twin


@pytest.mark.parametrize("name", ALL_PAIRS)
def test_all_pairs_of_a_large_table(spark, large, name):
    path, twin = large
    sql = {**workloads.oracle_sql(), **experiments.oracle_sql()}.get(name)
    mine = {**workloads.queries(), **experiments.queries()}[name](spark, path).toPandas()
    assert len(mine) and (sql is None or rows(mine) == rows(twin(sql)))
