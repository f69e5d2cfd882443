"""Completion: the evidence of all row pairs that violate preliminary constraints.

The constraints, less redundant ones, are put into families. Those with an equality of t and u share the shuffle of one: rows
are dealt by its code to buckets, left rows by the left attribute and right rows by the right one, a hot bucket being cut
into blocks that meet pairwise. The others go by blocks of the rows ordered by an attribute; block pairs that cannot hold a
violating pair, by the least and greatest codes of their rows, are never made. In a task the whole prefix tree runs over
one cluster pair; row pairs don't leave it, only distinct new keys do. Small tables are shipped whole, checked by size.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from dcmine.functions.logic import minimize_for_checking
from dcmine.functions.model import PredicateSpace, bits
from dcmine.operators.encode import Encoded, position_index
from dcmine.operators.evidence import EvidenceSet, Key, arrays
from dcmine.operators.sampling import predicate_selectivity
from dcmine.plans.kernels import Side
from dcmine.plans.tree import Node, Ranking, TreeRun, build_tree, plan_steps, whole
from dcmine.sources.shared import written


#: Hot buckets that are broadcast at most; more of them are joined by a shuffle.
HOT_BUCKETS = 1_000_000


@dataclass
class CompletionConfig:
    """local_rows: tables up to this are broadcast as code columns; bucket_rows, block_rows: rows of a task's side in the two tiers;
    block_fan, top_blocks: blocks whose ranges are gathered into one, until so many are left."""

    minimize: bool = True
    rules: str = "closure"
    use_symmetry: bool = True
    order: str = "ratio"
    pair_inequalities: bool = True
    merge_pairs: bool = True
    pipelined: bool = True
    witnesses: int | None = None
    small_pairs: int = 1024
    local_rows: int = 20_000
    bucket_rows: int = 20_000
    block_rows: int = 5_000
    block_fan: int = 64
    top_blocks: int = 1_024
    seed: int = 0


@dataclass
class Delta:
    keys: set[Key]
    violated: set[int]
    counters: Counter
    checked: int
    held: set[int] = field(default_factory=set)


def _side(frame: pd.DataFrame, columns: dict[str, np.ndarray]) -> Side:
    return Side(frame["rid"].to_numpy(), columns)


def _sides(enc_columns: dict[str, str], left: pd.DataFrame, right: pd.DataFrame | None = None) -> tuple[Side, Side]:
    if right is None:
        own = _side(left, arrays(left, enc_columns)[0])
        return own, own
    a, b = arrays(left, enc_columns, (right,))
    return _side(left, a), _side(right, b)


def _result(space: PredicateSpace, run: TreeRun) -> pd.DataFrame:
    """Keys as rows with kind 0, violated constraints and counters as rows with kind 1 and 2."""
    words = [f"w{i}" for i in range(len(space.words))]
    out = pd.DataFrame(sorted(run.keys), columns=words, dtype=np.int64)
    out.insert(0, "kind", 0)
    out["name"], out["amount"] = "", 0
    rest = [{"kind": 1, "name": format(dc, "x"), "amount": 1} for dc in run.violated]
    rest += [{"kind": 2, "name": k, "amount": int(v)} for k, v in run.counters.items()]
    if rest:
        out = pd.concat([out, pd.DataFrame(rest).assign(**dict.fromkeys(words, 0))], ignore_index=True)
    return out.astype({**dict.fromkeys(words, np.int64), "kind": np.int32, "amount": np.int64, "name": object})[["kind", "name", "amount", *words]]


def _schema(space: PredicateSpace) -> str:
    return "kind int, name string, amount bigint, " + ", ".join(f"w{i} bigint" for i in range(len(space.words)))


def _gather(space: PredicateSpace, made: list[DataFrame], checked: int) -> Delta:
    delta = Delta(set(), set(), Counter(), checked)
    words = [f"w{i}" for i in range(len(space.words))]
    for df in made:
        for r in df.groupBy("kind", "name", *words).agg(F.sum("amount").alias("total"), F.max("amount").alias("most")).collect():  # distinct keys only
            if r["kind"] == 0:
                delta.keys.add(tuple(r[w] for w in words))
            elif r["kind"] == 1:
                delta.violated.add(int(r["name"], 16))
            else:
                delta.counters[r["name"]] = max(delta.counters[r["name"]], r["most"]) if r["name"] == "peak_live" else delta.counters[r["name"]] + r["total"]
    return delta


def _runner(enc: Encoded, config: CompletionConfig, root: Node):
    space, columns, both = enc.space, enc.columns, config.use_symmetry

    def run(left: pd.DataFrame, right: pd.DataFrame | None = None) -> pd.DataFrame:
        l, r = _sides(columns, left, right)
        t = TreeRun(space, l, r, both, config.witnesses, config.merge_pairs, config.pipelined, small_pairs=config.small_pairs)
        if len(l.rid) and len(r.rid):
            t.run(root, (whole(l), whole(r)))
        return _result(space, t)

    return run


def _local(enc: Encoded, steps: dict[int, list], config: CompletionConfig) -> DataFrame:
    """The table to every task, each with a share of the constraints that keeps common prefixes together."""
    spark = enc.rows.sparkSession
    frame = enc.rows.toPandas().sort_values("rid")
    ordered = sorted(steps, key=lambda dc: steps[dc])
    tasks = min(len(ordered), spark.sparkContext.defaultParallelism)
    chunks = [{dc: steps[dc] for dc in own} for own in np.array_split(np.array(ordered, object), tasks)]
    shared = spark.sparkContext.broadcast((frame, chunks))
    space, columns = enc.space, enc.columns
    options = {"both_ways": config.use_symmetry, "witnesses": config.witnesses, "merge": config.merge_pairs, "pipelined": config.pipelined, "small_pairs": config.small_pairs}

    def run(parts):
        rows, own = shared.value
        side, _ = _sides(columns, rows)
        for part in parts:
            for k in part["id"]:
                t = TreeRun(space, side, side, **options)
                t.run(build_tree(own[k]), (whole(side), whole(side)))
                yield _result(space, t)

    return spark.range(tasks).repartition(tasks).mapInPandas(run, _schema(space))


def _unbroken(enc: Encoded, steps: dict[int, list], config: CompletionConfig) -> set[int]:
    """Of the constraints those that are seen to hold by the distinct values of their attributes, where these are few: rows of the same
    values break a constraint alike, so that two of each are enough, and one where there is one row."""
    space, out, left = enc.space, set(), dict(steps)
    used = {dc: frozenset(x for i in bits(dc) for x in (space.predicates[i].left, space.predicates[i].right)) for dc in steps}
    for names in [frozenset().union(*used.values()), *sorted(set(used.values()), key=lambda x: (-len(x), sorted(x)))]:
        own = {dc: s for dc, s in left.items() if used[dc] <= names}
        if not own:
            continue
        codes = [enc.code(x) for x in sorted(names)]
        values = enc.rows.groupBy(*codes).agg(F.count(F.lit(1)).alias("__n")).limit(config.local_rows + 1).toPandas()
        if len(values) > config.local_rows:
            continue  # told by the attributes of fewer constraints, or by the rows
        twice = pd.concat([values, values[values["__n"] > 1]], ignore_index=True)
        frame = pd.DataFrame({c: twice[c] if c in codes else np.zeros(len(twice), np.int64) for c in enc.columns.values()})
        side, _ = _sides(enc.columns, frame.assign(rid=np.arange(len(frame))))
        t = TreeRun(space, side, side, config.use_symmetry, 1, config.merge_pairs, config.pipelined, small_pairs=config.small_pairs)
        t.run(build_tree(own), (whole(side), whole(side)))
        out |= set(own) - t.violated
        left = {dc: s for dc, s in left.items() if dc not in own}
    return out


def _family(enc: Encoded, a: str, b: str, steps: dict[int, list], config: CompletionConfig) -> DataFrame | None:
    """Constraints that share the equality t.a = u.b, by buckets of its code. Rows of hot buckets are copied for every block they meet, so
    that constraints that hold by their values alone are left out before."""
    buckets = max(1, -(-enc.n // config.bucket_rows))
    bucket = lambda c: F.pmod(F.xxhash64(F.col(enc.code(c))), F.lit(buckets))
    left, right = enc.rows.withColumn("bucket", bucket(a)), enc.rows.withColumn("bucket", bucket(b))
    sizes = left.groupBy("bucket").count()
    if a != b:
        sizes = sizes.unionByName(right.groupBy("bucket").count()).groupBy("bucket").agg(F.max("count").alias("count"))
    hot = sizes.where(F.col("count") > 2 * config.bucket_rows).select("bucket", F.ceil(F.col("count") / config.bucket_rows).cast("int").alias("cuts"))
    is_hot = not hot.isEmpty()
    if is_hot:
        held = _unbroken(enc, steps, config)
        steps = {dc: s for dc, s in steps.items() if dc not in held}
        if not steps:
            return None
    run = _runner(enc, config, build_tree(steps))
    if a == b and not is_hot:
        return left.repartition(buckets, "bucket").groupBy("bucket").applyInPandas(lambda rows: run(rows.drop(columns="bucket")), _schema(enc.space))
    hot = written(hot, "hot-buckets")
    if hot.count() <= HOT_BUCKETS:
        hot = F.broadcast(hot)
    cut = lambda df: df.join(hot, "bucket", "left").withColumn("cuts", F.coalesce("cuts", F.lit(1)))
    every = F.explode(F.sequence(F.lit(0), F.col("cuts") - 1))
    own = F.pmod(F.xxhash64("rid"), F.col("cuts")).cast("int")
    left, right = cut(left).withColumn("i", own).withColumn("j", every), cut(right).withColumn("j", own).withColumn("i", every)
    return _cogrouped(enc, left, right, ["bucket", "i", "j"], run)


def _cogrouped(enc: Encoded, left: DataFrame, right: DataFrame, keys: list[str], run) -> DataFrame:
    held = ["rid", *enc.columns.values()]

    def both(l: pd.DataFrame, r: pd.DataFrame) -> pd.DataFrame:
        return run(l.set_axis([c[2:] for c in l.columns], axis=1)[held], r.set_axis([c[2:] for c in r.columns], axis=1)[held])

    # Both sides come from one table; names of their own keep the analyser from mixing them up.
    named = lambda df, mark: df.select(*(F.col(c).alias(f"{mark}_{c}") for c in [*keys, *held]))
    left, right = named(left, "l"), named(right, "r")
    return left.groupBy(*(f"l_{k}" for k in keys)).cogroup(right.groupBy(*(f"r_{k}" for k in keys))).applyInPandas(both, _schema(enc.space))


def can_hold(space: PredicateSpace, dc: int, code) -> F.Column:
    """Whether two blocks (aliases p, q with min_, max_ of each code) may hold a violating pair, by their ranges."""
    out = F.lit(True)
    for i in bits(dc):
        x = space.predicates[i]
        q = "p" if x.single else "q"
        a0, a1 = F.col(f"p.min_{code(x.left)}"), F.col(f"p.max_{code(x.left)}")
        b0, b1 = F.col(f"{q}.min_{code(x.right)}"), F.col(f"{q}.max_{code(x.right)}")
        out = out & {
            "=": (a0 <= b1) & (b0 <= a1), "!=": ~((a0 == a1) & (b0 == b1) & (a0 == b0)), "<": a0 < b1, "<=": a0 <= b1, ">": a1 > b0, ">=": a1 >= b0,
        }[x.op]
    return out


def _block_pairs(ranges: DataFrame, codes: list[str], may: F.Column, config: CompletionConfig) -> DataFrame:
    """Pairs (i, j) of blocks that may hold a violating pair. Ranges are gathered level by level until few are left, whose pairs are
    all tried; down the levels only the parts of pairs that may hold one are, joined by their parents' numbers."""
    levels, n = [ranges], ranges.count()
    while n > config.top_blocks:
        over = F.floor(F.col("block") / config.block_fan).alias("block")
        gathered = levels[-1].groupBy(over).agg(*(f(f"{m}_{c}").alias(f"{m}_{c}") for c in codes for m, f in (("min", F.min), ("max", F.max))))
        levels.append(written(gathered, "block-ranges"))
        n = -(-n // config.block_fan)
    ends = [F.col("p.block").alias("i"), F.col("q.block").alias("j")]
    pairs = written(levels[-1].alias("p").join(levels[-1].alias("q"), may).select(*ends), "block-pairs")
    for level in reversed(levels[:-1]):
        inside = level.withColumn("over", F.floor(F.col("block") / config.block_fan))
        both = pairs.join(inside.alias("p"), F.col("i") == F.col("p.over")).join(inside.alias("q"), F.col("j") == F.col("q.over"))
        pairs = written(both.where(may).select(*ends), "block-pairs")
    return pairs


def _blocks(enc: Encoded, attribute: str, steps: dict[int, list], config: CompletionConfig) -> DataFrame:
    """Constraints without an equality: blocks of the rows in an attribute's order, pruned by ranges."""
    places = position_index(enc.rows.select("rid", enc.code(attribute)), enc.code(attribute))
    blocked = written(enc.rows.join(places.select("rid", F.floor(F.col("pos") / config.block_rows).alias("block")), "rid"), "blocks")
    codes = list(enc.columns.values())
    ranges = written(blocked.groupBy("block").agg(*(f(c).alias(f"{n}_{c}") for c in codes for n, f in (("min", F.min), ("max", F.max)))), "block-ranges")
    may = F.lit(False)
    for dc in steps:
        may = may | can_hold(enc.space, dc, enc.code)
    pairs = _block_pairs(ranges, codes, may, config)
    left = blocked.join(pairs, blocked["block"] == pairs["i"])
    right = blocked.join(pairs, blocked["block"] == pairs["j"])
    return _cogrouped(enc, left, right, ["i", "j"], _runner(enc, config, build_tree(steps)))


def families(space: PredicateSpace, steps: dict[int, list], selectivity: list[float]) -> dict[tuple[str, str] | str, dict[int, list]]:
    """Constraints by the equality that the most of them share per selected pair; those without one by the attribute of an inequality."""
    frequency: Counter = Counter()
    equalities = {dc: [i for i in bits(dc) if space.predicates[i].op == "=" and not space.predicates[i].single] for dc in steps}
    for own in equalities.values():
        frequency.update(own)
    out: dict[tuple[str, str] | str, dict[int, list]] = {}
    for dc, own in equalities.items():
        if own:
            best = max(own, key=lambda i: (frequency[i] / max(selectivity[i], 1e-9), -i))
            x = space.predicates[best]
            # The shared equality comes first; refiners commute, so what is found is the same.
            out.setdefault((x.left, x.right), {})[dc] = [(best,), *(s for s in steps[dc] if s != (best,))]
        else:
            two = [space.predicates[i] for i in bits(dc)]
            ordered = [x.left for x in two if x.op not in ("=", "!=") and not x.single] or [x.left for x in two]
            out.setdefault(ordered[0], {})[dc] = steps[dc]
    return out


def delta_evidence(enc: Encoded, constraints: list[int], evidence: EvidenceSet, config: CompletionConfig | None = None, known: set[int] = frozenset()) -> Delta:
    """Evidence of all pairs that violate one of the constraints (of at most `witnesses` pairs a leaf and task, if set). known:
    constraints that were found to hold over the whole table and need no other look; held: those found so now."""
    config = config or CompletionConfig()
    space = enc.space
    if config.minimize:
        kept = minimize_for_checking(space, constraints, config.rules, config.use_symmetry)
    else:
        kept = list(constraints)
    kept = [dc for dc in kept if dc not in known]
    if not kept or enc.n < 2:
        return Delta(set(), set(), Counter(), len(kept))
    steps = plan_steps(space, kept, evidence, Ranking(config.order, config.seed), config.pair_inequalities)
    if enc.n <= config.local_rows:
        made = [_local(enc, steps, config)]
    else:
        made = []
        for by, own in families(space, steps, predicate_selectivity(evidence)).items():
            made.append(_family(enc, *by, own, config) if isinstance(by, tuple) else _blocks(enc, by, own, config))
        made = [df for df in made if df is not None]
    delta = _gather(space, made, len(kept))
    delta.counters["tree_edges"] = build_tree(steps).edges()
    delta.held = set(kept) - delta.violated
    return delta


def naive_violations(enc: Encoded, dc: int, max_pairs: float = 5e8) -> DataFrame:
    """All pairs, tested one by one: t, u ids of the violating ones."""
    if enc.n * (enc.n - 1) > max_pairs:
        raise ValueError(f"{enc.n} rows are too many to test all pairs")
    cond = F.col("t.rid") != F.col("u.rid")
    for i in bits(dc):
        cond = cond & predicate_column(enc, i)
    return enc.rows.alias("t").join(enc.rows.alias("u"), cond).select(F.col("t.rid").alias("t"), F.col("u.rid").alias("u"))


def predicate_column(enc: Encoded, i: int) -> F.Column:
    x = enc.space.predicates[i]
    a, b = F.col(f"t.{enc.code(x.left)}"), F.col(f"{'t' if x.single else 'u'}.{enc.code(x.right)}")
    return {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[x.op]
