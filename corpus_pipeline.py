"""The corpus pipeline: toxicity, exact dedup, near dedup, mixing, encoding; each stage written and read again.

Every stage works on all rows that its predecessor kept and returns the columns of `documents`, but for the last one,
which returns ids and their offsets. Defined results for nulls, empty texts, ties, repeats and empty tables are those of
the operators; a stage never drops a row because its id or text is null.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from dcmine.llm import byte_bpe, exact_dedup, mixing, simhash, toxicity
from dcmine.llm.common import table, written

#: SQL has no byte-pair encoding and no neighbour votes: the pipeline is tested against a brute-force version.
ORACLE_SQL = None


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents whose score reaches one half."""
    model = toxicity.learn(docs, table(spark, sf_dir, "labels"))
    rows = docs.select(F.struct(*docs.columns).alias("row"))
    return toxicity.score_documents(rows, model, keys=("row",)).where("predicted = 0").select("row.*")


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts that are equal without blanks the longest stays, then the one of smallest id."""
    return exact_dedup.keep_first_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by shingles of five words at a similarity of 0.8 or more, the smallest id stays. Links come from the fingerprint
    index of op3, verified on the shingles, and from rare shingles for whatever it misses."""
    return simhash.keep_representatives(docs, shingle=5, similarity=0.8)


def mix_domains(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats documents of scarce languages until the languages' token totals have tempered shares; drops none."""
    return mixing.mix(docs, mixing.learn_languages(docs, table(spark, sf_dir, "labels")))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids, piece_points, piece_ids."""
    from dcmine import _tokenizer_assets

    return byte_bpe.encode_documents(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), outputs="ids")


STAGES = [("toxicity", drop_toxic), ("exact dedup", drop_exact_copies), ("near dedup", drop_near_copies), ("mixing", mix_domains), ("byte bpe", encode)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}")
    return docs
