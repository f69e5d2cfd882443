"""Exact dedup against a persistent digest index that is bucketed and sorted by digest.

A batch is reduced to (doc_id, digest, code points); its distinct digests meet the index in a sort-merge anti-join and
the unseen ones are appended. Texts never enter a shuffle, so the cost beside one scan is about 100 bytes a row.

Defined results: null text counts as empty; all empty texts form one group; repeated rows with one doc_id count as rows
of one group, and those with the text that stays are all `kept` (`keep_first_copies` leaves one of them); an empty batch
gives no rows; extra columns are ignored; texts of any length are digested whole. A digest that an earlier batch registered
keeps that batch's document: later copies are all dropped, however long they are. A batch that is ingested again under its
name, after a failure at any point or after other batches, gives the decisions of its first time. Group sizes count the rows
of all batches so far. An index has one writer at a time.
"""

from __future__ import annotations

import hashlib
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from dcmine.llm.common import BLANK, exists, fresh_path, text_or_empty, work_dir, written


def normalised(text: Column) -> Column:
    return F.regexp_replace(text, BLANK + "+", "")


def digests(docs: DataFrame) -> DataFrame:
    """One narrow row per document."""
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.sha2(normalised(text_or_empty()).cast("binary"), 256).alias("digest"),
        F.length(text_or_empty()).cast("long").alias("n_points"),
    )


class DigestIndex:
    """Datasource tables at a location, opened again by any later session: `keepers`, the document that stays of each digest and
    the batch that brought it, and `sizes`, the rows of each digest in each batch. The number of buckets is stored with them."""

    def __init__(self, spark: SparkSession, location: str, buckets: int | None = None):
        self.spark, self.location = spark, location.rstrip("/")
        self.buckets = self._stored_buckets(buckets)
        tag = hashlib.md5(self.location.encode()).hexdigest()[:16]
        self.names = {}
        for part, columns in (("keepers", "keep_id BIGINT"), ("sizes", "n_rows BIGINT")):
            self.names[part] = f"digest_{part}_{tag}"
            spark.sql(
                f"CREATE TABLE IF NOT EXISTS {self.names[part]} (digest STRING, {columns}, batch STRING) USING parquet "
                f"CLUSTERED BY (digest) SORTED BY (digest) INTO {self.buckets} BUCKETS LOCATION '{self.location}/{part}'"
            )

    def _stored_buckets(self, wanted: int | None) -> int:
        place = f"{self.location}/about"
        if exists(self.spark, f"{place}/_SUCCESS"):
            stored = self.spark.read.schema("buckets int").parquet(place).first()["buckets"]
            if wanted not in (None, stored):
                raise ValueError(f"the index at {self.location} has {stored} buckets, not {wanted}")
            return stored
        wanted = wanted or int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        self.spark.range(1).select(F.lit(wanted).alias("buckets")).write.mode("overwrite").parquet(place)
        return wanted

    def rows(self, part: str = "keepers") -> DataFrame:
        self.spark.catalog.refreshTable(self.names[part])
        return self.spark.table(self.names[part])

    def _append(self, part: str, rows: DataFrame) -> None:
        """Only rows that the index lacks are passed here, so that a repeated or half-done append is made good."""
        rows.repartition(self.buckets, "digest").sortWithinPartitions("digest").write.insertInto(self.names[part])

    def ingest(self, docs: DataFrame, batch: str | None = None) -> DataFrame:
        """Registers a batch; returns doc_id, keep_id, group_size, kept, text_sha256, one row per row of the batch."""
        batch = batch or uuid.uuid4().hex
        narrow = written(digests(docs), "digests")
        best = F.max(F.struct("n_points", (-F.col("doc_id")).alias("minus_id")))
        groups = narrow.groupBy("digest").agg((-best["minus_id"]).alias("own_keep"), F.count(F.lit(1)).alias("own_rows"))
        groups = written(groups.repartition(self.buckets, "digest"), "digest-groups")
        unseen = groups.join(self.rows().hint("merge"), "digest", "left_anti")
        self._append("keepers", written(unseen.select("digest", F.col("own_keep").alias("keep_id"), F.lit(batch).alias("batch")), "digests-unseen"))
        uncounted = groups.join(self.rows("sizes").where(F.col("batch") == batch).hint("merge"), "digest", "left_anti")
        self._append("sizes", written(uncounted.select("digest", F.col("own_rows").alias("n_rows"), F.lit(batch).alias("batch")), "digests-uncounted"))
        found = groups.select("digest").join(self.rows().hint("merge"), "digest").select("digest", "keep_id", (F.col("batch") == batch).alias("is_new"))
        sizes = self.rows("sizes").groupBy("digest").agg(F.sum("n_rows").alias("group_size"))
        # Written, so that the last join is between plain exchanges and one text with very many rows can be split.
        found = written(found.join(sizes.hint("merge"), "digest"), "digests-found")
        return narrow.join(found, "digest").select(
            "doc_id", "keep_id", "group_size", (F.col("is_new") & F.col("doc_id").eqNullSafe(F.col("keep_id"))).alias("kept"), F.col("digest").alias("text_sha256")
        )


def exact_dedup(docs: DataFrame, location: str | None = None, buckets: int | None = None, batch: str | None = None) -> DataFrame:
    """Decisions for one batch; without a location the index is a new one in the shared folder."""
    spark = docs.sparkSession
    work_dir(spark)
    return DigestIndex(spark, location or fresh_path(spark, "digest-index"), buckets).ingest(docs, batch)


def keep_first_copies(docs: DataFrame, location: str | None = None) -> DataFrame:
    """The rows that stay, with all their columns. Rows without an id stay; of repeated rows with one id and text one stays."""
    decisions = written(exact_dedup(docs, location).where("doc_id IS NOT NULL").select("doc_id", "text_sha256", "kept"), "digest-decisions")
    many = written(decisions.groupBy("doc_id").count().where("count > 1").select("doc_id"), "digest-repeats")
    out = decisions.where("NOT kept").select("doc_id").unionByName(many)
    single = docs.join(out.hint("shuffle_hash"), "doc_id", "left_anti").select(*docs.columns)
    if many.isEmpty():
        return single
    digest = F.sha2(normalised(text_or_empty()).cast("binary"), 256)
    kept = decisions.where("kept").select("doc_id", F.col("text_sha256").alias("kept digest"))
    again = docs.join(many.hint("shuffle_hash"), "doc_id", "left_semi").select(F.struct(*docs.columns).alias("row"), F.col("doc_id").cast("long").alias("kept id"), digest.alias("kept digest"))
    kept = kept.withColumnRenamed("doc_id", "kept id")
    again = again.join(kept, ["kept id", "kept digest"], "left_semi").dropDuplicates(["kept id", "kept digest"])
    return single.unionByName(again.select("row.*"))
