"""Constraints over streams: keyed state for keys and dependencies, windowed counts, joins, and discovery kept up by micro-batch."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from dcmine.functions.model import PredicateSpace
from dcmine.operators.encode import encode_table
from dcmine.operators.evidence import EvidenceSet
from dcmine.operators.inversion import invert_branching
from dcmine.operators.sampling import sample_evidence
from dcmine.plans.completion import delta_evidence
from dcmine.sources.shared import fresh_path
from dcmine.sources.tables import load


def events_by_day(spark: SparkSession, sf_dir: str) -> tuple[str, object]:
    """The events as one folder of files by day, for the file source; and their schema."""
    path = fresh_path(spark, "event-days")
    e = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    days = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))
    last = e.agg(F.max(days)).first()[0] or 0
    for k in range(5):  # files of later days are written later: the source reads them in that order
        part = e.where((days * 5 / (last + 1)).cast("int") == k)
        part.coalesce(1).sortWithinPartitions("ts").write.mode("append").parquet(path)
    return path, e.schema


def stream_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, schema = events_by_day(spark, sf_dir)
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 2).parquet(path)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and returns its output table."""
    spark = stream.sparkSession
    out, marks = fresh_path(spark, "stream-out"), fresh_path(spark, "stream-marks")
    if mode == "append":
        stream.writeStream.format("parquet").option("checkpointLocation", marks).trigger(availableNow=True).start(out).awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{out}/batch={number}/")

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return spark.read.option("recursiveFileLookup", True).parquet(out)


def first_value_conflicts(stream: DataFrame, key: str, dependent: str) -> DataFrame:
    """Rows that break key -> dependent against the first value seen of their key, which alone is kept as state."""

    def check(keys: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(parts), ignore_index=True).sort_values(["ts", "event_id"])  # one key's rows of one trigger
        if not state.exists:
            state.update((rows[dependent].iloc[0],))
        first = state.get[0]
        bad = rows.loc[rows[dependent] != first, dependent]
        if len(bad):
            yield pd.DataFrame({"key": keys[0], "first": first, "found": bad})

    kept = stream.select(F.col(key).alias("key"), dependent, "ts", "event_id")
    return kept.groupBy("key").applyInPandasWithState(check, "key bigint, first string, found string", "first string", "append", GroupStateTimeout.NoTimeout)


class DiscoveryMonitor:
    """Keeps the minimal constraints of a growing table.

    What holds so far is checked on the rows so far by completion, which follows equalities and block ranges instead of comparing
    all pairs; only distinct evidence of violations comes to the driver, and constraints are inverted anew only if there is some.
    Batches and evidence are kept beside each other: a monitor started again on the same folder goes on from them, and a batch
    that comes twice is written over. Columns are compared as in discovery, nulls first."""

    def __init__(self, space: PredicateSpace, id_column: str, base_path: str) -> None:
        self.space, self.id, self.path = space, id_column, base_path
        self.evidence = EvidenceSet(space)
        self.constraints: list[int] | None = None
        self.inversions = 0

    def _evidence_path(self) -> str:
        return f"{self.path.rstrip('/')}-evidence"

    def _recall(self, spark: SparkSession) -> None:
        """Evidence that a monitor on this folder has found before."""
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self._evidence_path())
        if path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(path):
            rows = spark.read.schema("key array<bigint>").option("recursiveFileLookup", True).parquet(self._evidence_path())
            self.evidence.merge({tuple(r["key"]) for r in rows.distinct().collect()})

    def _learn(self, spark: SparkSession, keys: set, number: int, step: str) -> None:
        if new := keys - set(self.evidence.counts):
            self.evidence.merge(new)
            spark.createDataFrame([(list(k),) for k in new], "key array<bigint>").write.mode("overwrite").parquet(f"{self._evidence_path()}/batch={number}/{step}")
            self.constraints = invert_branching(self.evidence.masks(), self.space)
            self.inversions += 1

    def update(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        rows = batch.select(self.id, *[a for a in self.space.attributes if a != self.id])
        rows.write.mode("overwrite").parquet(f"{self.path}/batch={number}/")
        if self.constraints is None:
            self._recall(spark)
            self.constraints = invert_branching(self.evidence.masks(), self.space)
        so_far = encode_table(spark.read.schema(rows.schema).option("recursiveFileLookup", True).parquet(self.path), self.space)
        if not len(self.evidence):
            self._learn(spark, set(sample_evidence(so_far).evidence.counts), number, "sampled")
        self._learn(spark, delta_evidence(so_far, self.constraints, self.evidence).keys, number, "completed")

    def follow(self, stream: DataFrame) -> None:
        marks = fresh_path(stream.sparkSession, "monitor-marks")
        stream.writeStream.foreachBatch(self.update).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
