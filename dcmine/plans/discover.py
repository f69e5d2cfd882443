"""Whole methods: sample-invert-complete discovery, sample only, the all-pairs baseline with cover search, FDs alone."""

from __future__ import annotations

import time
from collections import Counter
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession, functions as F

from dcmine.functions.logic import closed, facts, mirrored, oriented
from dcmine.functions.model import Group, PredicateSpace, bits
from dcmine.operators.classify import classify
from dcmine.operators.encode import Encoded, encode_table
from dcmine.operators.evidence import EvidenceSet, all_pairs_evidence
from dcmine.operators.inversion import cover_search, invert_branching, invert_incremental, invert_parallel
from dcmine.operators.predspace import build_predicate_space
from dcmine.operators.sampling import sample_evidence
from dcmine.plans.completion import CompletionConfig, delta_evidence
from dcmine.sources.shared import written


@dataclass
class SicConfig:
    """Options of discovery; each is a variant that can be measured.

    inverter: incremental, branching, parallel or cover. completion: full evaluates all violating pairs once, witness a few
    per leaf and task until nothing is violated, naive tests all pairs. max_dc_size: all constraints of so many predicates
    and no larger ones. sample_rows bounds the rows that sampling looks at; completion always covers the whole table."""

    k: int = 20
    sampler: str = "ring"
    focused_threshold: float = 0.005
    focused_max_runs: int | None = None
    max_seconds: float | None = None
    seed: int = 0
    sample_rows: int = 2_000_000
    shard_rows: int = 100_000
    inverter: str = "branching"
    max_dc_size: int | None = None
    completion: str = "full"
    witnesses: int = 16
    max_rounds: int = 200
    check: CompletionConfig = field(default_factory=CompletionConfig)
    null_policy: str = "value"
    space_mode: str = "same_only"
    orientation: str = "one"
    reduce_output: bool = False
    max_pairs: float = 5e8
    max_driver_evidence: int = 2_000_000


@dataclass
class DiscoveryResult:
    space: PredicateSpace
    masks: list[int]
    evidence: EvidenceSet
    phases: dict[str, float]
    counters: Counter
    complete_to: int | None = None

    def to_df(self, spark: SparkSession) -> DataFrame:
        return constraints_frame(spark, self.space, self.masks)

    def details(self, spark: SparkSession) -> DataFrame:
        rows = [(n, m.bit_count(), [str(self.space.predicates[i]) for i in bits(m)], classify(self.space, m), self.space.text(m)) for n, m in enumerate(self.masks)]
        return spark.createDataFrame(rows, "dc_id bigint, size int, predicates array<string>, kind string, dc string")


def constraints_frame(spark: SparkSession, space: PredicateSpace, masks: list[int]) -> DataFrame:
    return spark.createDataFrame([(space.text(m), m.bit_count()) for m in masks], "dc string, size int")


def invert(spark: SparkSession, evidence: EvidenceSet, space: PredicateSpace, config: SicConfig, counters: Counter) -> list[int]:
    masks = evidence.masks()
    if config.inverter == "branching":
        return invert_branching(masks, space, config.max_dc_size)
    if config.inverter == "parallel":
        return invert_parallel(spark, masks, space, config.max_dc_size)
    found = invert_incremental(masks, space, counters=counters) if config.inverter == "incremental" else cover_search(masks, space)
    return [m for m in found if config.max_dc_size is None or m.bit_count() <= config.max_dc_size]


def discover_sic(df: DataFrame, space: PredicateSpace | None = None, config: SicConfig | None = None) -> DiscoveryResult:
    """Samples evidence, inverts it, finds the evidence of pairs that break what came out, inverts again: exact."""
    config = config or SicConfig()
    spark, phases, counters = df.sparkSession, {}, Counter()
    space = space or build_predicate_space(df, config.space_mode, orientation=config.orientation)
    clock = time.monotonic()

    def lap(name: str) -> None:
        nonlocal clock
        phases[name] = phases.get(name, 0.0) + time.monotonic() - clock
        clock = time.monotonic()

    enc = encode_table(df, space, config.null_policy)
    lap("encode")
    sampled = sample_evidence(enc, config.k, config.focused_threshold, config.focused_max_runs, config.max_seconds, config.seed, sample_rows=config.sample_rows, shard_rows=config.shard_rows, method=config.sampler)
    evidence = sampled.evidence
    counters["pairs_sampled"], counters["evidence_sampled"] = sampled.evaluations, len(evidence)
    lap("sampling")
    phases["random_share"], phases["focused_share"] = sampled.random_seconds, sampled.focused_seconds
    masks = invert(spark, evidence, space, config, counters)
    counters["preliminary"] = len(masks)
    lap("inversion")
    check = replace(config.check, witnesses=config.witnesses if config.completion == "witness" else None)
    size = config.shard_rows
    while config.completion == "witness" and enc.n >= 4 * size:
        masks = _settle_on_prefix(enc, size, masks, evidence, config, check, counters)
        size *= 8
        lap("prefix")
    known: set[int] = set()
    for round_ in range(config.max_rounds):
        if config.completion == "naive":
            delta = set(all_pairs_evidence(enc, config.max_pairs).counts)
        else:
            found = delta_evidence(enc, masks, evidence, check, known)
            delta, known = found.keys, known | found.held
            for k, v in found.counters.items():
                counters[k] = max(counters[k], v) if k == "peak_live" else counters[k] + v
            if not round_:
                counters["checked"], counters["violated"] = found.checked, len(found.violated)
        lap("completion")
        new = evidence.merge(delta)
        counters["evidence_completed"] += new
        if len(evidence) > config.max_driver_evidence:
            raise ValueError(f"{len(evidence)} distinct evidences are more than max_driver_evidence; use fewer predicates")
        if not new:
            break
        masks = invert(spark, evidence, space, config, counters)
        lap("inversion")
        if config.completion != "witness":
            break  # all pairs that violate a preliminary constraint are in: what is left holds
    else:
        raise RuntimeError(f"witness completion did not end in {config.max_rounds} rounds")
    if config.reduce_output:
        masks = reduce_implied(space, masks)
    return DiscoveryResult(space, masks, evidence, phases, counters, config.max_dc_size)


def _settle_on_prefix(enc: Encoded, size: int, masks: list[int], evidence: EvidenceSet, config: SicConfig, check: CompletionConfig, counters: Counter) -> list[int]:
    """Witness rounds over the first rows, which are a random part of the table: most of what is false is told there, so that fewer
    rounds go over the table. Those still go over the whole of it until nothing is violated."""
    part = replace(enc, rows=written(enc.rows.where(F.col("rid") < size), "prefix"), n=size)
    for _ in range(config.max_rounds):
        new = evidence.merge(delta_evidence(part, masks, evidence, check).keys)
        counters["evidence_prefix"] += new
        if not new or len(evidence) > config.max_driver_evidence:
            break
        masks = invert(enc.rows.sparkSession, evidence, enc.space, config, counters)
    return masks


def discover_sample_only(df: DataFrame, space: PredicateSpace | None = None, config: SicConfig | None = None) -> DiscoveryResult:
    """The first two steps: constraints of the sample, some of which may be false and some missing."""
    config = config or SicConfig()
    space = space or build_predicate_space(df, config.space_mode, orientation=config.orientation)
    enc = encode_table(df, space, config.null_policy)
    s = sample_evidence(enc, config.k, config.focused_threshold, config.focused_max_runs, config.max_seconds, config.seed, sample_rows=config.sample_rows, shard_rows=config.shard_rows, method=config.sampler)
    counters = Counter(pairs_sampled=s.evaluations)
    return DiscoveryResult(space, invert(df.sparkSession, s.evidence, space, config, counters), s.evidence, {}, counters, config.max_dc_size)


def discover_apc(
    df: DataFrame, space: PredicateSpace | None = None, transitivity_pruning: bool = False, max_pairs: float = 5e8, search: str = "cover", null_policy: str = "value", tasks: int | None = None, max_seconds: float | None = None
) -> DiscoveryResult:
    """Baseline: the evidence of all pairs, then a cover search (or, to cross-check, one of our inverters). tasks: the search too runs as
    Spark tasks. max_seconds: limit of the search, a TimeoutError beyond it."""
    space = space or build_predicate_space(df)
    clock = time.monotonic()
    enc = encode_table(df, space, null_policy)
    evidence = all_pairs_evidence(enc, max_pairs)
    phases = {"evidence": time.monotonic() - clock}
    clock = time.monotonic()
    counters: Counter = Counter(pairs_evaluated=enc.n * (enc.n - 1))
    masks = cover_search(evidence.masks(), space, transitivity_pruning, counters, max_seconds, df.sparkSession, tasks) if search == "cover" else invert_branching(evidence.masks(), space)
    phases["search"] = time.monotonic() - clock
    return DiscoveryResult(space, masks, evidence, phases, counters)


def reduce_implied(space: PredicateSpace, masks: list[int]) -> list[int]:
    """Drops constraints that follow from another one alone, by implication or mirror: a shorter list of the same meaning."""
    from dcmine.functions.logic import minimize_for_checking

    return sorted(minimize_for_checking(space, masks), key=lambda m: (m.bit_count(), m))


def equality_space(columns: list[str]) -> PredicateSpace:
    return PredicateSpace(tuple(Group(c, c, False) for c in columns))


def discover_fds(df: DataFrame) -> DataFrame:
    """Minimal functional dependencies alone: determinant (sorted, comma-joined; empty for a constant) and dependent; exact.

    Runs on equality outcomes only, so an evidence is an agree set; what discovery gathers settles each dependency. For each
    dependent attribute the agree sets without it are inverted: a determinant must hold an attribute outside of each."""
    columns = df.columns
    space = equality_space(columns)
    result = discover_sic(df, space, SicConfig())
    agree = {sum(1 << c for c in range(len(columns)) if e >> 2 * c & 1) for e in result.evidence.masks()}
    rows = []
    for d, name in enumerate(columns):
        lacking = [a for a in agree if not a >> d & 1]
        for lhs in minimal_hitting_sets([((1 << len(columns)) - 1) & ~a & ~(1 << d) for a in lacking]):
            rows.append((",".join(sorted(columns[i] for i in bits(lhs))), name))
    return df.sparkSession.createDataFrame(rows, "determinant string, dependent string")


def minimal_hitting_sets(sets: list[int]) -> list[int]:
    """All minimal sets that meet each given one; the empty set if none is given."""
    found = [0]
    for s in sorted(set(sets), key=int.bit_count):
        hit, miss = [m for m in found if m & s], [m for m in found if not m & s]
        for m in miss:
            for i in bits(s):
                new = m | 1 << i
                if not any(h & ~new == 0 for h in hit):
                    hit.append(new)
        found = [m for m in hit if not any(o != m and o & ~m == 0 for o in hit)]
    return sorted(set(found), key=lambda m: (m.bit_count(), m))


def implies(space: PredicateSpace, masks: list[int], dc: int) -> bool:
    """Whether a constraint follows from one of the list."""
    own = facts(space, dc)
    known = closed(own)[0] | oriented(own)
    return any(oriented(facts(space, m)) <= known or oriented(mirrored(facts(space, m))) <= known for m in masks)
