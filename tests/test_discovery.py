import random

import pytest

from dcmine.functions.model import Group, PredicateSpace
from dcmine.operators.encode import encode_table
from dcmine.operators.evidence import all_pairs_evidence, evidence_recall, mirror_key
from dcmine.operators.inversion import invert_branching, invert_parallel
from dcmine.operators.predspace import build_predicate_space, prepare, same_magnitude, shared_value_ratio
from dcmine.operators.sampling import predicate_selectivity, sample_evidence
from dcmine.operators.validate import approximate_dcs, check_dc, exact_selectivity
from dcmine.plans.completion import CompletionConfig, delta_evidence, naive_violations
from dcmine.plans.discover import SicConfig, discover_apc, discover_fds, discover_sample_only, discover_sic, implies
from dcmine.sources.tables import parcels

CONFIGS = {
    "default": SicConfig(),
    "gaps": SicConfig(k=1, focused_max_runs=0),
    "witness": SicConfig(k=1, focused_max_runs=0, completion="witness", witnesses=2),
    "tiles": SicConfig(k=1, focused_max_runs=0, check=CompletionConfig(local_rows=0, bucket_rows=4, block_rows=3)),
    "levels": SicConfig(k=1, focused_max_runs=0, check=CompletionConfig(local_rows=0, bucket_rows=4, block_rows=1, block_fan=2, top_blocks=2)),
    "refine_all": SicConfig(k=1, focused_max_runs=0, check=CompletionConfig(small_pairs=0)),
    "plain": SicConfig(k=1, focused_max_runs=0, check=CompletionConfig(minimize=False, use_symmetry=False, pair_inequalities=False, pipelined=False, order="random")),
    "naive": SicConfig(k=1, focused_max_runs=0, completion="naive", inverter="incremental"),
}


@pytest.fixture(scope="module")
def messy(spark):
    """Nulls, NaN, ties, repeated rows, a constant column and two columns that share values."""
    draw = random.Random(5)
    rows = [(draw.choice([None, 1, 2, 3]), draw.choice([1.5, float("nan"), -0.0, 0.0]), draw.choice(["x", "y", None]), 7, draw.randint(1, 3)) for _ in range(14)]
    return spark.createDataFrame(rows + rows[:2], "a int, f double, s string, k int, b int")


@pytest.mark.parametrize("name", CONFIGS)
def test_discovery_is_exact_on_parcels(spark, name):
    df = parcels(spark)
    space = build_predicate_space(df)
    found = discover_sic(df, space, CONFIGS[name])
    assert found.masks == discover_apc(df, space).masks


@pytest.mark.parametrize("name", ["default", "witness", "tiles", "plain", "refine_all"])
def test_discovery_is_exact_on_messy_rows(messy, name):
    space = PredicateSpace((*(Group(c, c, c != "s") for c in messy.columns), Group("a", "b", False, single=True), Group("a", "b", True)))
    assert discover_sic(messy, space, CONFIGS[name]).masks == discover_apc(messy, space, search="invert").masks


def test_rules_of_parcels(spark):
    df = parcels(spark)
    assert check_dc(df, "t.weight < u.weight & t.fee > u.fee & t.route = u.route", "id").first()["pairs"] == 0
    assert check_dc(df, "t.weight < u.weight & t.fee > u.fee", "id").first()["pairs"] == 2
    found = discover_sic(df, build_predicate_space(df))
    texts = {found.space.text(m) for m in found.masks}
    assert "t.id = u.id" in texts
    kinds = {r["kind"] for r in found.details(spark).collect()}
    assert {"ucc", "fd"} <= kinds


@pytest.mark.parametrize("n", [0, 1, 2])
def test_tiny_tables(spark, n):
    df = spark.createDataFrame([(i, "v") for i in range(n)], "a int, b string")
    found = discover_sic(df)
    assert len(found.masks) == (8 if n < 2 else len(discover_apc(df).masks))


def test_completion_finds_both_directions_and_only_real_evidence(spark):
    df = parcels(spark)
    space = build_predicate_space(df)
    enc = encode_table(df, space)
    full, pre = all_pairs_evidence(enc), sample_evidence(enc, k=1, focused=False).evidence
    delta = delta_evidence(enc, invert_branching(pre.masks(), space), pre)
    assert set(pre.counts) | delta.keys <= set(full.counts)
    assert {mirror_key(space, k) for k in full.counts} == set(full.counts)
    assert all(mirror_key(space, k) in delta.keys for k in delta.keys)
    assert evidence_recall(full, full) == 1 and sum(full.counts.values()) == 42


def test_naive_violations(spark):
    df = parcels(spark)
    space = build_predicate_space(df)
    enc = encode_table(df, space)
    assert naive_violations(enc, space.mask("t.sender = u.sender")).count() == 6
    assert naive_violations(enc, space.mask("t.id = u.id")).count() == 0


def test_parallel_inversion(spark):
    df = parcels(spark)
    space = build_predicate_space(df)
    own = all_pairs_evidence(encode_table(df, space)).masks()
    assert invert_parallel(spark, own, space) == invert_branching(own, space)


def test_sample_only_and_implied(spark):
    df = parcels(spark)
    some = discover_sample_only(df, config=SicConfig(k=1, focused_max_runs=0))
    assert some.masks
    full = discover_sic(df, config=SicConfig(reduce_output=True))
    whole = discover_sic(df)
    assert len(full.masks) < len(whole.masks)
    assert all(implies(whole.space, full.masks, m) for m in whole.masks)


def test_fds(spark):
    df = spark.createDataFrame([(1, 1, "a"), (2, 1, "a"), (3, 2, "a"), (3, 2, "a")], "x int, y int, z string")
    found = {(r["determinant"], r["dependent"]) for r in discover_fds(df).collect()}
    assert found == {("x", "y"), ("", "z")}


def test_approximate(spark):
    df = spark.createDataFrame([(i, i // 2 if i else 5) for i in range(8)], "a int, b int")
    space = build_predicate_space(df)
    weighted = all_pairs_evidence(encode_table(df, space)).weighted()
    exact = {m for m, _ in approximate_dcs(space, weighted, 0.0)}
    assert exact == set(discover_apc(df, space).masks) - {m for m in discover_apc(df, space).masks if m.bit_count() > 3}
    assert all(share <= 0.2 for _, share in approximate_dcs(space, weighted, 0.2))


def test_statistics(spark):
    df = spark.createDataFrame([(1, 2, 100), (2, 3, 300), (3, 4, 500)], "a int, b int, c int")
    assert {(r["a"], r["b"]): round(r["ratio"], 3) for r in shared_value_ratio(df, ["a", "b", "c"]).collect()} == {("a", "b"): 0.667, ("a", "c"): 0.0, ("b", "c"): 0.0}
    assert {(r["a"], r["b"]): r["similar"] for r in same_magnitude(df, ["a", "b", "c"]).collect()}[("a", "b")]
    assert len(build_predicate_space(df, "restricted").predicates) == 18 + 8
    shares = {r["op"]: r["selectivity"] for r in exact_selectivity(df, "a").collect()}
    assert shares["<"] == shares[">"] == 0.5 and shares["="] == 0


def test_prepare(spark):
    df = spark.sql("SELECT 1 AS a, named_struct('x', 2, 'y', 'z') AS s")
    assert prepare(df).columns == ["a", "s_x", "s_y"]
    with pytest.raises(TypeError):
        prepare(spark.sql("SELECT map(1, 2) AS m"))


def test_null_policy_drop(messy):
    space = PredicateSpace((Group("a", "a", True), Group("s", "s", False)))
    kept = messy.dropna(subset=["a", "s"]).count()
    assert encode_table(messy, space, "drop").n == kept


def test_selectivity_estimate(spark):
    df = spark.range(300).selectExpr("id", "id % 3 AS g")
    enc = encode_table(df, build_predicate_space(df))
    shares = dict(zip(map(str, enc.space.predicates), predicate_selectivity(sample_evidence(enc, focused=False).evidence)))
    assert abs(shares["t.g = u.g"] - 99 / 299) < 0.05
