r"""Secret scans through an incremental blob ledger.

Every version of a text is addressed by the SHA-256 of its content. The ledger holds the (blob, rule version) pairs
already scanned; only blobs without such a pair are read again, once each, and what is found there is joined back to all
rows (paths, historical versions) that hold the blob. All of it is DataFrame expressions: match positions come from the
lengths of the matches and of the gaps between them.

Defined results: null text is the empty text; null or repeated ids are rows like others; texts of any length are scanned whole; an
empty table gives no rows; extra columns are ignored. Spans are code points, end exclusive, whole matches; per kind they're leftmost and don't
overlap, over kinds they may.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from dcmine.llm.common import fresh_path, text_or_empty, written


@dataclass(frozen=True)
class Rule:
    """A pattern; a match counts if the group has at least `least` code points. hints: one of them (lower case) is in any text with a match."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1
    hints: tuple[str, ...] = ()


#: Fixed values of the contract: the three base kinds, in their order.
BASE_RULES = (
    Rule("assign", r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8, ("password", "passwd", "secret", "token", "apikey", "api_key")),
    Rule("access", r"AKIA[A-Z0-9]{12,}", 0, 16, ("akia",)),
    Rule("hex", r"[0-9a-f]{32,}", 0, 32),
)
#: Public credential formats that the scan adds.
MORE_RULES = (
    Rule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----", hints=("private key-----",)),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}", hints=("ghp_", "gho_", "ghu_", "ghs_", "ghr_")),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}", hints=("xox",)),
    Rule("google", r"AIza[A-Za-z0-9_-]{35}", hints=("aiza",)),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]*", hints=("eyj",)),
)
RULES = BASE_RULES + MORE_RULES
RULE_VERSION = "base-1+formats-1"

_SPAN = "array<struct<start:bigint,nth:int,stop:bigint,kind:string>>"


def rule_spans(text: Column, lowered: Column, nth: int, rule: Rule) -> Column:
    """Spans of one rule. A text without any hint isn't matched at all."""
    pattern = F.lit(rule.pattern)
    hits = F.regexp_extract_all(text, pattern, F.lit(0))
    gaps = F.split(text, rule.pattern, -1)
    zero = F.struct(F.lit(0).cast("bigint").alias("at"), F.lit(None).cast(_SPAN).alias("out"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gaps"])
        stop = start + F.length(x["hits"])
        span = F.struct(start.alias("start"), F.lit(nth).alias("nth"), stop.alias("stop"), F.lit(rule.kind).alias("kind"))
        valued = F.length(F.regexp_extract(x["hits"], rule.pattern, rule.group)) if rule.group else F.length(x["hits"])
        before = F.coalesce(acc["out"], F.array().cast(_SPAN))
        return F.struct(stop.alias("at"), F.when(valued >= rule.least, F.concat(before, F.array(span))).otherwise(before).alias("out"))

    pairs = F.arrays_zip(F.slice(gaps, 1, F.size(hits)).alias("gaps"), hits.alias("hits"))
    found = F.coalesce(F.aggregate(pairs, zero, step)["out"], F.array().cast(_SPAN))
    if not rule.hints:
        return F.when(text.rlike(rule.pattern), found).otherwise(F.array().cast(_SPAN))
    hinted = F.lit(False)
    for word in rule.hints:
        hinted = hinted | F.contains(lowered, F.lit(word))
    return F.when(hinted, found).otherwise(F.array().cast(_SPAN))


def find_spans(blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """blob_id, spans for rows of blob_id, text."""
    lowered = blobs.withColumn("lowered", F.lower("text"))
    each = [rule_spans(F.col("text"), F.col("lowered"), i, r) for i, r in enumerate(rules)]
    return lowered.select("blob_id", F.array_sort(F.concat(*each)).alias("spans"))


def rendered(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["stop"].cast("string"))), ",")


class BlobLedger:
    """Two Parquet tables at a location, both by rule_version: ledger(blob_id) of all blobs scanned, and findings(blob_id, spans) of
    those in which something was found."""

    def __init__(self, spark: SparkSession, location: str, rules: tuple[Rule, ...] = RULES, rule_version: str = RULE_VERSION):
        self.spark, self.location, self.rules, self.version = spark, location.rstrip("/"), rules, rule_version

    def _load(self, name: str, schema: str) -> DataFrame:
        path = f"{self.location}/{name}"
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        if not p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(p):
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(path).where(F.col("rule_version") == self.version)

    def ledger(self) -> DataFrame:
        return self._load("ledger", "blob_id string, rule_version string")

    def findings(self) -> DataFrame:
        return self._load("findings", f"blob_id string, spans {_SPAN}, rule_version string")

    def scan(self, versions: DataFrame, key: str = "doc_id") -> DataFrame:
        """key, blob_id, spans for every row of versions(key, text); scans what the ledger lacks and enters it."""
        addressed = versions.select(F.col(key), text_or_empty().alias("text")).withColumn("blob_id", F.sha2(F.col("text").cast("binary"), 256))
        paths = written(addressed.select(key, "blob_id"), "blob-paths")
        unseen = paths.groupBy("blob_id").agg(F.min(key).alias("holder")).join(self.ledger().select("blob_id"), "blob_id", "left_anti")
        unseen = written(unseen.withColumnRenamed("blob_id", "unseen_id"), "blobs-unseen")
        if not unseen.isEmpty():
            on = (F.col("blob_id") == F.col("unseen_id")) & F.col(key).eqNullSafe(F.col("holder"))
            texts = addressed.join(unseen.hint("shuffle_hash"), on, "left_semi").select("blob_id", "text")
            # Filtered after the grouping: a filter on spans must not be moved below the join, where seen blobs would be scanned too.
            new = find_spans(texts, self.rules).dropDuplicates(["blob_id"]).where(F.size("spans") > 0).withColumn("rule_version", F.lit(self.version))
            new.write.mode("append").partitionBy("rule_version").parquet(f"{self.location}/findings")
            # The ledger is written after the findings: a run that dies in between scans its blobs again, and duplicates are dropped on reading.
            unseen.select(F.col("unseen_id").alias("blob_id"), F.lit(self.version).alias("rule_version")).write.mode("append").partitionBy("rule_version").parquet(f"{self.location}/ledger")
        # Written, so that both sides of the join are plain exchanges by blob and one blob with very many paths can be split.
        held = self.findings().select("blob_id", "spans").join(paths.select("blob_id").distinct(), "blob_id", "left_semi")
        found = written(held.dropDuplicates(["blob_id"]), "blob-findings")
        return paths.join(found, "blob_id", "left").select(key, "blob_id", F.coalesce("spans", F.array().cast(_SPAN)).alias("spans"))


def scan_secrets(docs: DataFrame, location: str | None = None) -> DataFrame:
    """doc_id, blob_id, spans of every row."""
    spark = docs.sparkSession
    return BlobLedger(spark, location or fresh_path(spark, "blob-ledger")).scan(docs)


def digest_columns(found: DataFrame) -> DataFrame:
    """The contract's columns of scan_secrets' result."""
    base = [r.kind for r in BASE_RULES]
    of = lambda kind: F.size(F.filter("spans", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        *(of(k) for k in base),
        F.sha2(rendered(F.filter("spans", lambda x: x["kind"].isin(base))).cast("binary"), 256).alias("base_sha256"),
        rendered(F.col("spans")).alias("spans"),
    )
