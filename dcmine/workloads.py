"""The registered queries on the given tables, and DuckDB twins made from the same descriptions.

A workload is a table or join with its columns' classes. Twins of discovery don't share code with it: they compare all row
pairs, list all combinations of each attribute's satisfiable operators and keep those that no evidence contains and
whose every predicate alone saves them from some evidence.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, functions as F

from dcmine.functions.model import Group, PredicateSpace
from dcmine.functions.sqlapi import mask_text
from dcmine.operators import validate
from dcmine.operators.classify import classify, non_fd_share
from dcmine.operators.encode import encode_table, position_index
from dcmine.operators.evidence import all_pairs_evidence, evidence_recall
from dcmine.operators.inversion import invert_branching, invert_incremental, maximal_evidence
from dcmine.operators.predspace import build_predicate_space, same_magnitude, shared_value_ratio
from dcmine.operators.sampling import predicate_selectivity, sample_evidence
from dcmine.plans import discover
from dcmine.plans.completion import CompletionConfig, delta_evidence
from dcmine.plans.discover import SicConfig, constraints_frame
from dcmine import twins
from dcmine.sources import tables as src

Query = Callable[[SparkSession, str], DataFrame]


@dataclass(frozen=True)
class Workload:
    name: str
    load: Query
    sql: str
    ordered: tuple[str, ...]
    textual: tuple[str, ...]
    columns: tuple[str, ...]

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.load(spark, sf_dir).select(*self.columns)

    def space(self) -> PredicateSpace:
        return PredicateSpace(tuple(Group(c, c, c in self.ordered) for c in self.columns))


def _workload(name: str, load: Query, sql: str, classes: str) -> Workload:
    """classes: column:O or column:E, in order."""
    parts = [x.split(":") for x in classes.split()]
    return Workload(name, load, sql, tuple(c for c, k in parts if k == "O"), tuple(c for c, k in parts if k == "E"), tuple(c for c, _ in parts))


def _table(name: str) -> Query:
    return lambda spark, sf_dir: src.load(spark, sf_dir, name)


#: Daily bars; ties of the time are settled by event_id.
BARS_SQL = (
    "SELECT event_type AS sym, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS day, arg_min(value, (ts, event_id)) AS open, max(value) AS high,"
    " min(value) AS low, arg_max(value, (ts, event_id)) AS close, count(*) AS vol FROM events GROUP BY 1, 2"
)
WORKLOADS = {
    w.name: w
    for w in (
        _workload("nation_region", src.nation_region, "SELECT * FROM nation JOIN region ON n_regionkey = r_regionkey", "n_nationkey:O n_name:E n_regionkey:O r_name:E"),
        _workload("supplier", _table("supplier"), "SELECT * FROM supplier", "s_suppkey:O s_name:E s_nationkey:O s_acctbal:O"),
        _workload("supplier_wide", src.supplier_wide, "SELECT * FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", "s_suppkey:O s_name:E s_nationkey:O s_acctbal:O n_name:E n_regionkey:O"),
        _workload("customer", _table("customer"), "SELECT * FROM customer", "c_custkey:O c_name:E c_nationkey:O c_acctbal:O c_mktsegment:E"),
        _workload("customer_wide", src.customer_wide, "SELECT * FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", "c_custkey:O c_name:E c_nationkey:E c_acctbal:O c_mktsegment:E n_name:E n_regionkey:E r_name:E"),
        _workload("part", _table("part"), "SELECT * FROM part", "p_partkey:O p_name:E p_brand:E p_type:E p_size:O p_retailprice:O"),
        _workload("orders", _table("orders"), "SELECT * FROM orders", "o_orderkey:O o_custkey:O o_orderstatus:E o_totalprice:O o_orderdate:O o_orderpriority:E"),
        _workload("documents", src.documents_labels, "SELECT * FROM documents JOIN labels USING (doc_id)", "doc_id:O lang:E source:E n_chars:O quality:O toxic:O"),
        _workload("events", _table("events"), "SELECT * FROM events", "event_id:O ts:O user_id:O event_type:E value:O"),
        _workload("bars", src.daily_bars, BARS_SQL, "sym:E day:O high:O low:O vol:O"),
        _workload("conversations", _table("conversations"), "SELECT * FROM conversations", "conv_id:O turn:O role:E"),
        _workload("lineitem5", _table("lineitem"), "SELECT * FROM lineitem", "l_orderkey:O l_linenumber:O l_returnflag:E l_linestatus:E l_shipdate:O"),
        _workload("lineitem7", _table("lineitem"), "SELECT * FROM lineitem", "l_orderkey:O l_partkey:O l_suppkey:O l_linenumber:O l_quantity:O l_returnflag:E l_linestatus:E"),
        _workload(
            "lineitem11", _table("lineitem"), "SELECT * FROM lineitem",
            "l_orderkey:O l_partkey:O l_suppkey:E l_linenumber:E l_quantity:O l_extendedprice:O l_discount:O l_tax:O l_returnflag:E l_linestatus:E l_shipdate:O",
        ),
    )
}


# --- twins in SQL ----------------------------------------------------------------------------------------------------


def _outcome_sql(c: str, ordered: bool) -> str:
    if ordered:
        return f"CASE WHEN t.{c} < u.{c} THEN '<' WHEN t.{c} = u.{c} THEN '=' ELSE '>' END"
    return f"CASE WHEN t.{c} = u.{c} THEN '=' ELSE '!=' END"


def _numbered(w: Workload) -> str:
    return f"r AS (SELECT row_number() OVER () AS id, {', '.join(w.columns)} FROM ({w.sql}))"


def evidence_sql(w: Workload) -> str:
    own = [f'{_outcome_sql(c, c in w.ordered)} AS "t.{c}|u.{c}"' for c in w.columns]
    return f"WITH {_numbered(w)} SELECT {', '.join(own)}, count(*) AS pairs FROM r t JOIN r u ON t.id <> u.id GROUP BY {', '.join(str(i + 1) for i in range(len(own)))}"


def _masks_sql(w: Workload) -> str:
    """CTEs r, ev(e) and c(p): rows, distinct evidence masks, candidate predicate sets."""
    space, terms, choices = w.space(), [], []
    for g, c in enumerate(w.columns):
        less, equal, more = space.outcome_masks[g]
        at = {p.op: 1 << i for i, p in enumerate(space.predicates) if p.group == g}
        if c in w.ordered:
            terms.append(f"CASE WHEN t.{c} < u.{c} THEN {less} WHEN t.{c} = u.{c} THEN {equal} ELSE {more} END")
            options = [0, *at.values(), at["<="] | at["!="], at[">="] | at["!="], at["<="] | at[">="]]
        else:
            terms.append(f"CASE WHEN t.{c} = u.{c} THEN {equal} ELSE {less} END")
            options = [0, *at.values()]
        choices.append(f"(VALUES {', '.join(f'({o})' for o in options)}) AS g{g}(m)")
    total = " + ".join(f"CAST({x} AS BIGINT)" for x in terms)
    every = " + ".join(f"CAST(g{g}.m AS BIGINT)" for g in range(len(w.columns)))
    return f"WITH {_numbered(w)}, ev AS (SELECT DISTINCT {total} AS e FROM r t JOIN r u ON t.id <> u.id), c AS (SELECT {every} AS p FROM {', '.join(choices)})"


def _text_sql(w: Workload) -> str:
    return "concat_ws(' & ', " + ", ".join(f"CASE WHEN p & {1 << i} <> 0 THEN '{x}' END" for i, x in enumerate(w.space().predicates)) + ")"


_MINIMAL = "SELECT p FROM c, ev WHERE p <> 0 GROUP BY p HAVING min(bit_count(p & ~e)) > 0 AND bit_or(CASE WHEN bit_count(p & ~e) = 1 THEN p & ~e ELSE 0 END) = p"


def constraints_sql(w: Workload, most: int | None = None) -> str:
    limit = f" WHERE bit_count(p) <= {most}" if most else ""
    return f"{_masks_sql(w)}, m AS ({_MINIMAL}) SELECT {_text_sql(w)} AS dc, CAST(bit_count(p) AS INTEGER) AS size FROM m{limit}"


# --- discovery -------------------------------------------------------------------------------------------------------


def sic(w: Workload, config: SicConfig | None = None) -> Query:
    return lambda spark, sf_dir: discover.discover_sic(w.frame(spark, sf_dir), w.space(), config).to_df(spark)


def apc(w: Workload, transitivity: bool) -> Query:
    return lambda spark, sf_dir: discover.discover_apc(w.frame(spark, sf_dir), w.space(), transitivity).to_df(spark)


def evidence(w: Workload) -> Query:
    return lambda spark, sf_dir: all_pairs_evidence(encode_table(w.frame(spark, sf_dir), w.space())).to_df(spark)


def by_inverter(w: Workload, how: str) -> Query:
    """Full evidence, then one inverter."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = all_pairs_evidence(encode_table(w.frame(spark, sf_dir), w.space()))
        config = SicConfig(inverter=how)
        from collections import Counter

        return constraints_frame(spark, w.space(), discover.invert(spark, found, w.space(), config, Counter()))

    return run


def continued(w: Workload) -> Query:
    """Incremental inversion of half of the evidence, then of the rest from where it stopped."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = sorted(all_pairs_evidence(encode_table(w.frame(spark, sf_dir), w.space())).masks())
        half = invert_incremental(own[::2], w.space())
        return constraints_frame(spark, w.space(), invert_incremental(own, w.space(), start=half))

    return run


def named_by_udf(w: Workload) -> Query:
    """Constraints as masks in a table, their texts by a pandas function."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = discover.discover_sic(w.frame(spark, sf_dir), w.space())
        masks = spark.createDataFrame([(format(m, "x"), m.bit_count()) for m in found.masks], "mask string, size int")
        return masks.select(mask_text(w.space(), F.col("mask")).alias("dc"), "size")

    return run


def equalities(w: Workload) -> PredicateSpace:
    """Equalities alone: a space without negations."""
    return PredicateSpace(tuple(Group(c, c, False, ops=("=",)) for c in w.columns))


def maximal_agree_sets(w: Workload) -> Query:
    """Sets of attributes that some pair of rows agrees on and no pair on more: the maximal evidence of equalities."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        space = equalities(w)
        own = maximal_evidence(all_pairs_evidence(encode_table(w.frame(spark, sf_dir), space)).masks(), space)
        return spark.createDataFrame([(space.text(m),) for m in own], "agree string")

    return run


def maximal_agree_sql(w: Workload) -> str:
    bits_ = " + ".join(f"CASE WHEN t.{c} = u.{c} THEN {1 << i} ELSE 0 END" for i, c in enumerate(w.columns))
    text = "concat_ws(' & ', " + ", ".join(f"CASE WHEN e & {1 << i} <> 0 THEN 't.{c} = u.{c}' END" for i, c in enumerate(w.columns)) + ")"
    return f"WITH {_numbered(w)}, ev AS MATERIALIZED (SELECT DISTINCT {bits_} AS e FROM r t JOIN r u ON t.id <> u.id) SELECT {text} AS agree FROM ev WHERE NOT EXISTS (SELECT 1 FROM ev f WHERE f.e <> ev.e AND ev.e & ~f.e = 0)"


def approximate(w: Workload, epsilon: float) -> Query:
    """Constraints of up to two predicates that hold but for a share of all ordered pairs, and that share."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        space = w.space()
        found = all_pairs_evidence(encode_table(w.frame(spark, sf_dir), space))
        rows = validate.approximate_dcs(space, [(space.evidence(k), n) for k, n in found.counts.items()], epsilon, 2)
        return spark.createDataFrame([(space.text(m), round(x, 9)) for m, x in rows], "dc string, share double")

    return run


def approximate_sql(w: Workload, epsilon: float) -> str:
    masks = _masks_sql(w).replace("SELECT DISTINCT", "SELECT", 1).replace(" AS e FROM r t JOIN r u ON t.id <> u.id)", " AS e, count(*) AS n FROM r t JOIN r u ON t.id <> u.id GROUP BY 1)")
    share = "m AS (SELECT p, sum(CASE WHEN p & ~e = 0 THEN n ELSE 0 END) / sum(n) AS share FROM c, ev WHERE bit_count(p) BETWEEN 1 AND 2 GROUP BY p), f AS (SELECT * FROM m WHERE share <= " + f"{epsilon})"
    return f"{masks}, {share} SELECT {_text_sql(w)} AS dc, round(share, 9) AS share FROM f WHERE NOT EXISTS (SELECT 1 FROM f g WHERE g.p <> f.p AND g.p & ~f.p = 0)"


def lattice(w: Workload) -> Query:
    """The twin's way, in Spark: combinations of operators against the evidence, kept by bit aggregates. Small spaces only."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        space = w.space()
        found = all_pairs_evidence(encode_table(w.frame(spark, sf_dir), space))
        ev = spark.createDataFrame([(m,) for m in found.masks()], "e bigint")
        candidates = spark.range(1).select(F.lit(0).cast("bigint").alias("p"))
        for g, x in enumerate(space.groups):
            at = {p.op: 1 << i for i, p in enumerate(space.predicates) if p.group == g}
            options = [0, *at.values()] + ([at["<="] | at["!="], at[">="] | at["!="], at["<="] | at[">="]] if x.ordered else [])
            candidates = candidates.select("p", F.explode(F.array(*(F.lit(o).cast("bigint") for o in options))).alias("o")).select((F.col("p") + F.col("o")).alias("p"))
        missing = F.col("p").bitwiseAND(F.bitwise_not("e"))
        kept = candidates.where("p <> 0").crossJoin(F.broadcast(ev)).groupBy("p").agg(F.min(F.bit_count(missing)).alias("least"), F.bit_or(F.when(F.bit_count(missing) == 1, missing).otherwise(F.lit(0).cast("bigint"))).alias("needed"))
        text = F.concat_ws(" & ", *(F.when(F.col("p").bitwiseAND(F.lit(1 << i).cast("bigint")) != 0, F.lit(str(x))) for i, x in enumerate(space.predicates)))
        return kept.where("least > 0 AND needed = p").select(text.alias("dc"), F.bit_count("p").cast("int").alias("size"))

    return run


def delta_theorem(w: Workload) -> Query:
    """One row: evidence of all pairs, of it what two random partners a row and completion find beyond it (none), and constraints
    that follow from what they find."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        space = w.space()
        enc = encode_table(w.frame(spark, sf_dir), space)
        full, pre = all_pairs_evidence(enc), sample_evidence(enc, k=2, focused=False).evidence
        delta = delta_evidence(enc, invert_branching(pre.masks(), space), pre)
        both = set(pre.counts) | delta.keys
        found = invert_branching([space.evidence(k) for k in both], space)
        return spark.createDataFrame([(len(full), len(both - set(full.counts)), len(found))], "evidence bigint, unreal bigint, constraints bigint")

    return run


def selectivity_estimates(w: Workload, every_partner: bool) -> Query:
    """Per predicate the share of pairs that satisfy it: of all pairs, or as sampling estimates it; with every partner sampled, the same."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        enc = encode_table(w.frame(spark, sf_dir), w.space())
        found = sample_evidence(enc, k=enc.n, focused=False).evidence if every_partner else all_pairs_evidence(enc)
        rows = [(str(p), round(x, 9)) for p, x in zip(w.space().predicates, predicate_selectivity(found))]
        return spark.createDataFrame(rows, "predicate string, selectivity double")

    return run


def selectivity_sql(w: Workload) -> str:
    """Every operator counted by itself over all pairs of rows."""
    counts = ", ".join(f"avg(CAST(t.{p.left} {'<>' if p.op == '!=' else p.op} u.{p.right} AS INTEGER)) AS c{i}" for i, p in enumerate(w.space().predicates))
    each = " UNION ALL ".join(f"SELECT '{p}' AS predicate, round(c{i}, 9) AS selectivity FROM s" for i, p in enumerate(w.space().predicates))
    return f"WITH {_numbered(w)}, s AS MATERIALIZED (SELECT {counts} FROM r t JOIN r u ON t.id <> u.id) {each}"


def sampling_recall(w: Workload) -> Query:
    """Distinct evidence of random sampling alone, of focused sampling with as many pairs, and of all pairs; recall is the first two's
    share of the last. Sampling draws from a seed."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        enc = encode_table(w.frame(spark, sf_dir), w.space())
        full = all_pairs_evidence(enc)
        focused = sample_evidence(enc)
        alone = sample_evidence(enc, k=max(1, focused.evaluations // max(1, enc.n)), focused=False)
        rows = [(n, s.evaluations, len(s.evidence), len(full), evidence_recall(s.evidence, full)) for n, s in (("focused", focused), ("random", alone))]
        return spark.createDataFrame(rows, "method string, pairs bigint, evidences int, all_evidences int, recall double")

    return run


def completed_recall(w: Workload) -> Query:
    """Distinct evidence that all pairs have, and recall after sampling and completion of whatever breaks some constraint: what is
    missing then breaks none, so that both invert to the same number of constraints."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        enc = encode_table(w.frame(spark, sf_dir), w.space())
        full, own = all_pairs_evidence(enc), sample_evidence(enc).evidence
        own.merge(delta_evidence(enc, invert_branching(own.masks(), w.space()), own).keys)
        same = len(invert_branching(own.masks(), w.space()))
        return spark.createDataFrame([(len(full), evidence_recall(own, full) <= 1, same)], "evidence bigint, real boolean, constraints bigint")

    return run


def kinds(w: Workload) -> Query:
    """Number of minimal constraints by kind."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = discover.discover_sic(w.frame(spark, sf_dir), w.space())
        rows = spark.createDataFrame([(classify(r.space, m),) for m in r.masks], "kind string")
        return rows.groupBy("kind").agg(F.count(F.lit(1)).alias("n"))

    return run


def of_kind(w: Workload, kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return discover.discover_sic(w.frame(spark, sf_dir), w.space()).details(spark).where(F.col("kind") == kind).select("dc", "size")

    return run


def kind_sql(w: Workload) -> str:
    space = w.space()
    at = lambda op, cs=None: sum(1 << i for i, p in enumerate(space.predicates) if p.op in op)
    equal, unequal, order = at(("=",)), at(("!=",)), at(("<", "<=", ">", ">="))
    same = " OR ".join(f"bit_count(p & {sum(1 << i for i, p in enumerate(space.predicates) if p.group == g)}) = 2" for g in range(len(space.groups)))
    return (
        f"CASE WHEN p & ~{equal} = 0 THEN 'ucc' WHEN bit_count(p & {unequal}) = 1 AND bit_count(p) > 1 AND p & ~{equal | unequal} = 0 THEN 'fd'"
        f" WHEN bit_count(p) = 2 AND p & ~{order} = 0 AND NOT ({same}) THEN 'od' ELSE 'other' END"
    )


def kinds_sql(w: Workload) -> str:
    return f"{_masks_sql(w)}, m AS ({_MINIMAL}) SELECT {kind_sql(w)} AS kind, count(*) AS n FROM m GROUP BY 1"


def of_kind_sql(w: Workload, kind: str | None = None) -> str:
    """Constraints of a kind, or all with their kinds."""
    own = f" FROM m WHERE {kind_sql(w)} = '{kind}'" if kind else f", {kind_sql(w)} AS kind FROM m"
    return f"{_masks_sql(w)}, m AS ({_MINIMAL}) SELECT {_text_sql(w)} AS dc, CAST(bit_count(p) AS INTEGER) AS size{own}"


def share_not_fd(w: Workload) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = discover.discover_sic(w.frame(spark, sf_dir), w.space())
        return spark.createDataFrame([(round(non_fd_share(r.space, r.masks), 6),)], "share double")

    return run


# --- experiment spaces that have attributes compared with each other -----------------------------------------------------


def bars_space(pairs: tuple[tuple[str, str], ...], single: bool, textual: tuple[str, ...] = ("sym",)) -> PredicateSpace:
    names = ("sym", "day", "open", "high", "low", "close", "vol")
    groups = [Group(c, c, c not in textual) for c in names]
    for a, b in pairs:
        groups += [Group(a, b, False, single=True)] * single + [Group(a, b, True)]
    return PredicateSpace(tuple(groups))


PRICES = ("open", "high", "low", "close")
PRICE_PAIRS = tuple((a, b) for i, a in enumerate(PRICES) for b in PRICES[i + 1 :])


def bars82(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seven attributes, 82 predicates: two textual, five numeric, six price pairs within and across rows."""
    return discover.discover_sic(src.daily_bars(spark, sf_dir), bars_space(PRICE_PAIRS, True, ("sym", "day"))).to_df(spark)


def bars74(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_sic(src.daily_bars(spark, sf_dir), bars_space(PRICE_PAIRS, False)).to_df(spark)


def orders34_space(spark: SparkSession, sf_dir: str) -> PredicateSpace:
    """Fifteen attributes compared for equality and one pair of attributes within and across rows: 34 predicates."""
    names = src.orders_wide(spark, sf_dir).columns
    pair = ("n_nationkey", "n_regionkey")
    return PredicateSpace((*(Group(c, c, False) for c in names), Group(*pair, False, single=True), Group(*pair, False)))


def orders34(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_sic(src.orders_wide(spark, sf_dir), orders34_space(spark, sf_dir)).to_df(spark)


ORDERS_WIDE_SQL = "SELECT * FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
#: Columns of orders_wide, in order.
ORDERS_WIDE = "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority c_name c_nationkey c_acctbal c_mktsegment n_nationkey n_name n_regionkey r_regionkey r_name".split()


def orders34_fixed_space() -> PredicateSpace:
    pair = ("n_nationkey", "n_regionkey")
    return PredicateSpace((*(Group(c, c, False) for c in ORDERS_WIDE), Group(*pair, False, single=True), Group(*pair, False)))


def lineitem50(most: int) -> Query:
    """Eleven attributes, 50 predicates, the whole table; all constraints of up to so many predicates."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        w = WORKLOADS["lineitem11"]
        config = SicConfig(max_dc_size=most, completion="witness", inverter="parallel", sample_rows=20_000, focused_max_runs=40)
        return discover.discover_sic(w.frame(spark, sf_dir), w.space(), config).to_df(spark)

    return run


def hourly82(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 82 predicates of the daily bars over hourly bars of each user, which grow with the events; constraints of up to two predicates."""
    config = SicConfig(max_dc_size=2, completion="witness")
    return discover.discover_sic(src.hourly_bars(spark, sf_dir), bars_space(PRICE_PAIRS, True, ("sym", "day")), config).to_df(spark)


#: Hourly bars of each user; sym is the user, day the hour since the first of January 2024.
HOURLY_SQL = (
    "SELECT user_id AS sym, date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) AS day, arg_min(value, (ts, event_id)) AS open, max(value) AS high,"
    " min(value) AS low, arg_max(value, (ts, event_id)) AS close, count(*) AS vol FROM events GROUP BY 1, 2"
)


def unrestricted_customer_space() -> PredicateSpace:
    """All five columns, and every two columns of like types compared within and across rows."""
    w = WORKLOADS["customer"]
    groups = [Group(c, c, c in w.ordered) for c in w.columns]
    for a, b in (("c_custkey", "c_nationkey"), ("c_custkey", "c_acctbal"), ("c_nationkey", "c_acctbal")):
        groups += [Group(a, b, True, single=True), Group(a, b, True)]
    return PredicateSpace((*groups, Group("c_name", "c_mktsegment", False, single=True), Group("c_name", "c_mktsegment", False)))


def unrestricted_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = WORKLOADS["customer"].frame(spark, sf_dir)
    return discover.discover_sic(df, build_predicate_space(df, "full")).to_df(spark)


def space_of(load: Query, mode: str) -> Query:
    """The predicates that a mode chooses for a table."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.createDataFrame([(str(p),) for p in build_predicate_space(load(spark, sf_dir), mode).predicates], "predicate string")

    return run


def restricted_sql(rows: str, numbers: tuple[str, ...], others: tuple[str, ...]) -> str:
    """Predicates of the restricted mode: of one attribute by its class; of two numbers if they share a fifth of their values, with
    order across rows if the means are of one magnitude. numbers: ordered columns of comparable types; others: strings."""
    orders, equals = ("=", "!=", "<", "<=", ">", ">="), ("=", "!=")
    texts = lambda a, b, ops, single: ", ".join(f"('t.{a} {o} {'t' if single else 'u'}.{b}')" for o in ops)
    parts = [f"SELECT * FROM (VALUES {texts(c, c, orders if c in numbers else equals, False)}) v(predicate)" for c in (*numbers, *others)]
    for own, number in ((numbers, True), (others, False)):
        for i, a in enumerate(own):
            for b in own[i + 1 :]:
                cast = (lambda c: f"CAST({c} AS DOUBLE)") if number else (lambda c: c)
                share = f"(SELECT count(*) FROM (SELECT {cast(a)} FROM r WHERE {a} IS NOT NULL INTERSECT SELECT {cast(b)} FROM r)) >= 0.2 * (SELECT least(count(DISTINCT {a}), count(DISTINCT {b})) FROM r)"
                alike = f"(SELECT avg({a}) * avg({b}) > 0 AND abs(log10(abs(avg({a}))) - log10(abs(avg({b})))) < 1 FROM r)" if number else "false"
                parts.append(f"SELECT * FROM (VALUES {texts(a, b, equals, True)}, {texts(a, b, equals, False)}) v(predicate) WHERE {share}")
                if number:
                    parts.append(f"SELECT * FROM (VALUES {texts(a, b, orders[2:], False)}) v(predicate) WHERE {share} AND {alike}")
    return f"WITH r AS MATERIALIZED ({rows}) {' UNION ALL '.join(parts)}"


def fds_sql(rows: str, columns: list[str]) -> str:
    """Minimal determinants from numbers of distinct combinations: X determines A if adding A gives no more of them."""
    n = len(columns)
    names = ", ".join(columns)
    sizes = f"(SELECT {(1 << n) - 1} - grouping({names}) AS s, count(*) AS n FROM r GROUP BY CUBE ({names}))"
    bit = {c: 1 << (n - 1 - i) for i, c in enumerate(columns)}
    each = " UNION ALL ".join(f"SELECT x.s, '{c}' AS dependent, {bit[c]} AS bit FROM k x JOIN k y ON y.s = x.s + {bit[c]} AND y.n = x.n WHERE x.s & {bit[c]} = 0" for c in columns)
    text = "concat_ws(',', " + ", ".join(f"CASE WHEN s & {bit[c]} <> 0 THEN '{c}' END" for c in sorted(columns)) + ")"
    return (
        f"WITH r AS MATERIALIZED (SELECT {names} FROM ({rows})), k AS MATERIALIZED (SELECT s, count(*) AS n FROM {sizes} GROUP BY s), f AS MATERIALIZED ({each})"
        f" SELECT {text} AS determinant, dependent FROM f WHERE NOT EXISTS (SELECT 1 FROM f g WHERE g.dependent = f.dependent AND g.s <> f.s AND g.s & ~f.s = 0)"
    )


# --- registry --------------------------------------------------------------------------------------------------------


def _registry() -> dict[str, tuple[Query, str | None]]:
    out: dict[str, tuple[Query, str | None]] = {}
    W = WORKLOADS
    for n in ("nation_region", "supplier", "customer", "part", "bars", "conversations"):
        out[f"evidence_{n}"] = (evidence(W[n]), evidence_sql(W[n]))
    for n in ("nation_region", "supplier", "supplier_wide", "customer", "customer_wide", "part", "orders", "documents", "events", "bars", "conversations"):
        out[f"sic_{n}"] = (sic(W[n]), constraints_sql(W[n]))
    for n in ("nation_region", "supplier", "customer", "bars"):
        out[f"apc_{n}"] = (apc(W[n], True), constraints_sql(W[n]))
        out[f"apc_nt_{n}"] = (apc(W[n], False), constraints_sql(W[n]))
    out["apc_nt_part"] = (apc(W["part"], False), constraints_sql(W["part"]))
    variants = {
        "nomin": SicConfig(check=CompletionConfig(minimize=False)),
        "nopipe": SicConfig(check=CompletionConfig(pipelined=False)),
        "nosymmetry": SicConfig(check=CompletionConfig(use_symmetry=False)),
        "nopairs": SicConfig(check=CompletionConfig(pair_inequalities=False)),
        "nomerge": SicConfig(check=CompletionConfig(merge_pairs=False)),
        "listed_rules": SicConfig(check=CompletionConfig(rules="listed")),
        **{f"order_{o}": SicConfig(check=CompletionConfig(order=o)) for o in ("ratio", "selectivity", "frequency", "random")},
        "witness": SicConfig(completion="witness"),
        "naive_completion": SicConfig(completion="naive"),
        "unfocused": SicConfig(focused_max_runs=0),
        "k5": SicConfig(k=5),
        "partner_sampler": SicConfig(sampler="partner"),
        "refine_all": SicConfig(check=CompletionConfig(small_pairs=0)),
        "threshold05": SicConfig(focused_threshold=0.05),
        "incremental": SicConfig(inverter="incremental"),
        "parallel": SicConfig(inverter="parallel"),
        "tiles": SicConfig(k=2, focused_max_runs=0, check=CompletionConfig(local_rows=0, bucket_rows=500, block_rows=250)),
    }
    for v, config in variants.items():
        out[f"sic_{v}_part"] = (sic(W["part"], config), constraints_sql(W["part"]))
    out["sic_size4_part"] = (sic(W["part"], SicConfig(max_dc_size=4)), constraints_sql(W["part"], 4))
    for how in ("incremental", "branching", "parallel", "cover"):
        out[f"invert_{how}_customer"] = (by_inverter(W["customer"], how), constraints_sql(W["customer"]))
    out["invert_continued_customer"] = (continued(W["customer"]), constraints_sql(W["customer"]))
    out["mask_text_customer"] = (named_by_udf(W["customer"]), constraints_sql(W["customer"]))
    out["maximal_agree_sets_customer_wide"] = (maximal_agree_sets(W["customer_wide"]), maximal_agree_sql(W["customer_wide"]))
    out["approximate_supplier_wide"] = (approximate(W["supplier_wide"], 0.02), approximate_sql(W["supplier_wide"], 0.02))
    out["approximate_part"] = (approximate(W["part"], 0.01), approximate_sql(W["part"], 0.01))
    out["sample_only_part"] = (lambda s, d: discover.discover_sample_only(W["part"].frame(s, d), W["part"].space(), SicConfig(k=2, focused_max_runs=4)).to_df(s), None)
    out["reduced_part"] = (sic(W["part"], SicConfig(reduce_output=True)), None)
    for kind in ("csv", "json", "orc"):
        out[f"sic_from_{kind}_supplier"] = (lambda s, d, k=kind: discover.discover_sic(src.round_trip(W["supplier"].frame(s, d), k), W["supplier"].space()).to_df(s), constraints_sql(W["supplier"]))
    out["sink_json_constraints_customer"] = (
        lambda s, d: src.constraints_as_json(discover.discover_sic(W["customer"].frame(s, d), W["customer"].space()).details(s)).select("dc", "size", "kind"),
        of_kind_sql(W["customer"]),
    )
    out["sink_table_orders"] = (
        lambda s, d: src.save_table(src.load(s, d, "orders").select("o_custkey", "o_totalprice"), "dcmine_orders_by_customer", (8, "o_custkey")).groupBy("o_custkey").agg(F.round(F.sum("o_totalprice"), 2).alias("total")),
        "SELECT o_custkey, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY 1",
    )
    out["lattice_supplier"] = (lattice(W["supplier"]), constraints_sql(W["supplier"]))
    for n in ("customer", "bars"):
        counted = f"{_masks_sql(W[n])}, m AS ({_MINIMAL}) SELECT (SELECT count(*) FROM ev) AS evidence"
        out[f"delta_theorem_{n}"] = (delta_theorem(W[n]), f"{counted}, CAST(0 AS BIGINT) AS unreal, (SELECT count(*) FROM m) AS constraints")
    out["completed_recall_part"] = (completed_recall(W["part"]), f"{_masks_sql(W['part'])}, m AS ({_MINIMAL}) SELECT (SELECT count(*) FROM ev) AS evidence, true AS real, (SELECT count(*) FROM m) AS constraints")
    out["selectivity_all_pairs_part"] = (selectivity_estimates(W["part"], False), selectivity_sql(W["part"]))
    out["selectivity_every_partner_supplier"] = (selectivity_estimates(W["supplier"], True), selectivity_sql(W["supplier"]))
    out["sampling_recall_part"] = (sampling_recall(W["part"]), None)
    for n in ("customer", "customer_wide", "part"):
        out[f"kinds_{n}"] = (kinds(W[n]), kinds_sql(W[n]))
    out["uccs_customer_wide"] = (of_kind(W["customer_wide"], "ucc"), of_kind_sql(W["customer_wide"], "ucc"))
    out["fd_constraints_customer_wide"] = (of_kind(W["customer_wide"], "fd"), of_kind_sql(W["customer_wide"], "fd"))
    out["ods_events"] = (of_kind(W["events"], "od"), of_kind_sql(W["events"], "od"))
    w = W["part"]
    out["non_fd_share_part"] = (share_not_fd(w), f"{_masks_sql(w)}, m AS ({_MINIMAL}) SELECT round(avg(CASE WHEN {kind_sql(w)} IN ('ucc', 'fd') THEN 0.0 ELSE 1.0 END), 6) AS share FROM m")
    out["bars82"] = (bars82, twins.constraints_sql(bars_space(PRICE_PAIRS, True, ("sym", "day")), BARS_SQL))
    out["bars74"] = (bars74, twins.constraints_sql(bars_space(PRICE_PAIRS, False), BARS_SQL))
    out["hourly82_size2"] = (hourly82, twins.constraints_sql(bars_space(PRICE_PAIRS, True, ("sym", "day")), HOURLY_SQL, 2))
    out["orders34"] = (orders34, twins.constraints_sql(orders34_fixed_space(), ORDERS_WIDE_SQL))
    out["unrestricted_customer"] = (unrestricted_customer, twins.constraints_sql(unrestricted_customer_space(), W["customer"].sql))
    out["sic_lineitem5"] = (sic(W["lineitem5"], SicConfig(completion="witness")), None)
    for most in (3, 4):
        out[f"lineitem50_size{most}"] = (lineitem50(most), None)
    out["space_restricted_orders_wide"] = (
        space_of(lambda s, d: src.orders_wide(s, d).drop("o_orderdate"), "restricted"),
        restricted_sql(ORDERS_WIDE_SQL, ("o_orderkey", "o_custkey", "o_totalprice", "c_nationkey", "c_acctbal", "n_nationkey", "n_regionkey", "r_regionkey"), ("o_orderstatus", "o_orderpriority", "c_name", "c_mktsegment", "n_name", "r_name")),
    )
    out["space_full_customer"] = (
        space_of(_table("customer"), "full"), " UNION ALL ".join(f"SELECT '{p}' AS predicate" for p in unrestricted_customer_space().predicates),
    )
    out |= _checks()
    return out


def _checks() -> dict[str, tuple[Query, str | None]]:
    load = src.load
    out: dict[str, tuple[Query, str | None]] = {}
    out["viol_filter_lineitem_orders"] = (
        lambda s, d: src.lineitem_orders(s, d).where(F.col("l_shipdate") < F.col("o_orderdate")).agg(F.count(F.lit(1)).alias("n")),
        "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate < o_orderdate",
    )
    out["viol_key_lineitem"] = (
        lambda s, d: validate.key_violations(load(s, d, "lineitem"), ["l_orderkey", "l_linenumber"]),
        "SELECT CAST(sum(n * (n - 1)) AS BIGINT) AS pairs FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_orderkey, l_linenumber)",
    )
    out["viol_fd_orders"] = (
        lambda s, d: validate.fd_violating_pairs(load(s, d, "orders"), ["o_custkey"], "o_orderpriority"),
        "SELECT count(*) AS pairs FROM orders t JOIN orders u ON t.o_custkey = u.o_custkey AND t.o_orderpriority <> u.o_orderpriority",
    )
    out["viol_fd_groups_customer"] = (
        lambda s, d: validate.fd_violations(src.customer_wide(s, d), ["n_regionkey"], "n_name"),
        "SELECT n_regionkey, count(DISTINCT n_name) AS n_values, count(*) AS n_rows FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1 HAVING count(DISTINCT n_name) > 1",
    )
    out["viol_order_pair_part"] = (
        lambda s, d: validate.check_dc(load(s, d, "part"), "not(t.p_partkey <= u.p_partkey and t.p_retailprice > u.p_retailprice)", "p_partkey"),
        "SELECT count(*) AS pairs, count(DISTINCT t.p_partkey) AS rows FROM part t JOIN part u ON t.p_partkey < u.p_partkey AND t.p_retailprice > u.p_retailprice",
    )
    out["viol_order_part"] = (
        lambda s, d: validate.check_dc(load(s, d, "part"), "t.p_size < u.p_size", "p_partkey"),
        "SELECT count(*) AS pairs, count(DISTINCT t.p_partkey) AS rows FROM part t JOIN part u ON t.p_size < u.p_size",
    )
    out["viol_unequal_supplier"] = (
        lambda s, d: validate.check_dc(load(s, d, "supplier"), "t.s_nationkey != u.s_nationkey", "s_suppkey"),
        "SELECT count(*) AS pairs, count(DISTINCT t.s_suppkey) AS rows FROM supplier t JOIN supplier u ON t.s_nationkey <> u.s_nationkey",
    )
    bars = f"b AS (SELECT row_number() OVER (ORDER BY sym, day) AS id, * FROM ({BARS_SQL}))"
    numbered = lambda s, d: src.daily_bars(s, d).withColumn("id", F.concat_ws(":", "sym", "day"))
    out["viol_mixed_bars"] = (
        lambda s, d: validate.check_dc(numbered(s, d), "t.sym = u.sym & t.day < u.day & t.vol > u.vol", "id"),
        f"WITH {bars} SELECT count(*) AS pairs, count(DISTINCT t.id) AS rows FROM b t JOIN b u ON t.sym = u.sym AND t.day < u.day AND t.vol > u.vol",
    )
    out["viol_cross_bars"] = (
        lambda s, d: validate.check_dc(numbered(s, d), "t.low > u.high", "id"),
        f"WITH {bars} SELECT count(*) AS pairs, count(DISTINCT t.id) AS rows FROM b t JOIN b u ON t.low > u.high AND t.id <> u.id",
    )
    out["od_breaks_bars"] = (
        lambda s, d: validate.od_breaks(src.daily_bars(s, d), ["sym"], "day", "vol").select("sym", "day", "vol", "most_before"),
        f"WITH b AS ({BARS_SQL}), m AS (SELECT sym, day, vol, max(vol) OVER (PARTITION BY sym ORDER BY day RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS most_before FROM b) SELECT * FROM m WHERE vol < most_before",
    )
    for t, c in (("orders", "o_orderpriority"), ("lineitem", "l_quantity")):
        ordered = c == "l_quantity"
        ops = [("=", "q"), ("!=", "1 - q")] + ([("<", "(1 - q) / 2"), ("<=", "(1 + q) / 2"), (">", "(1 - q) / 2"), (">=", "(1 + q) / 2")] if ordered else [])
        body = " UNION ALL ".join(f"SELECT '{o}' AS op, {e} AS selectivity FROM s" for o, e in ops)
        out[f"selectivity_exact_{t}"] = (
            lambda s, d, t=t, c=c, o=ordered: validate.exact_selectivity(load(s, d, t), c, o).withColumn("selectivity", F.round("selectivity", 9)),
            f"WITH g AS (SELECT count(*)::DOUBLE AS n FROM {t} GROUP BY {c}), s AS (SELECT sum(n * (n - 1)) / (sum(n) * (sum(n) - 1)) AS q FROM g) SELECT op, round(selectivity, 9) AS selectivity FROM ({body})",
        )
    share = ["o_orderkey", "o_custkey"]
    out["share_ratio_orders"] = (
        lambda s, d: shared_value_ratio(load(s, d, "orders"), share).withColumn("ratio", F.round("ratio", 9)),
        "SELECT 'o_custkey' AS a, 'o_orderkey' AS b, round((SELECT count(*) FROM (SELECT o_custkey FROM orders INTERSECT SELECT o_orderkey FROM orders)) / least(count(DISTINCT o_custkey), count(DISTINCT o_orderkey)), 9) AS ratio FROM orders",
    )
    out["magnitude_lineitem"] = (
        lambda s, d: same_magnitude(load(s, d, "lineitem"), ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]),
        "WITH m AS (SELECT 'l_quantity' AS c, avg(l_quantity) AS v FROM lineitem UNION ALL SELECT 'l_extendedprice', avg(l_extendedprice) FROM lineitem UNION ALL SELECT 'l_discount', avg(l_discount) FROM lineitem UNION ALL SELECT 'l_tax', avg(l_tax) FROM lineitem)"
        " SELECT a.c AS a, b.c AS b, a.v * b.v > 0 AND abs(log10(a.v) - log10(b.v)) < 1 AS similar FROM m a JOIN m b ON a.c < b.c",
    )

    def encoded(s: SparkSession, d: str) -> DataFrame:
        w = WORKLOADS["customer"]
        enc = encode_table(w.frame(s, d), w.space())
        return enc.rows.groupBy(F.col(enc.code("c_mktsegment")).alias("code")).agg(F.count(F.lit(1)).alias("n"))

    out["encode_customer"] = (encoded, "SELECT dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS code, count(*) AS n FROM customer GROUP BY c_mktsegment")
    out["position_index_part"] = (
        lambda s, d: position_index(load(s, d, "part").select(F.col("p_partkey").alias("rid"), "p_size"), "p_size"),
        "SELECT p_partkey AS rid, row_number() OVER (ORDER BY p_size, p_partkey) - 1 AS pos, rank() OVER (ORDER BY p_size) - 1 AS start, count(*) OVER (PARTITION BY p_size) AS size FROM part",
    )
    for n in ("customer_wide", "orders", "part", "supplier_wide"):
        w = WORKLOADS[n]
        out[f"fds_{n}"] = (lambda s, d, w=w: discover.discover_fds(w.frame(s, d)), fds_sql(w.sql, list(w.columns)))
    return out


def queries() -> dict[str, Query]:
    return {n: q for n, (q, _) in _registry().items()}


def oracle_sql() -> dict[str, str]:
    return {n: sql for n, (_, sql) in _registry().items() if sql}


