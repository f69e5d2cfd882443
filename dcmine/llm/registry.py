"""The queries opN_<name> and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from dcmine.llm.common import split_remainder, table


def op5_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm.ann import nearest

    vectors = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").alias("vector"))
    return nearest(vectors, vectors.where(F.col("vec_id") % 50 == 0), k=5)


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine import _tokenizer_assets

    from dcmine.llm.byte_bpe import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), outputs="digests")


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm.license_scan import scan_licenses

    return scan_licenses(table(spark, sf_dir, "documents"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm.exact_dedup import exact_dedup

    return exact_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm import toxicity

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.learn(docs, table(spark, sf_dir, "labels"))
    return toxicity.score_documents(docs, model).withColumn("held_out", split_remainder(5) == 0)


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm import quality

    measures = quality.measured(table(spark, sf_dir, "documents").select("doc_id", "text"))
    model = quality.learn(measures, table(spark, sf_dir, "labels"))
    return quality.score_measures(measures, model).withColumn("held_out", split_remainder(3) == 1)


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm import mixing

    docs = table(spark, sf_dir, "documents")
    return mixing.mixture(docs, mixing.learn_languages(docs, table(spark, sf_dir, "labels")))


def op3_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm import simhash

    return simhash.digest_columns(simhash.simhash_groups(table(spark, sf_dir, "documents").select("doc_id", "text"), shingle=3, bits=2))


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm import secret_scan

    return secret_scan.digest_columns(secret_scan.scan_secrets(table(spark, sf_dir, "documents").select("doc_id", "text")))


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcmine.llm import language_id

    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = language_id.learn(docs.where(split_remainder(5) != 0))
    return language_id.identify(docs, model).withColumn("held_out", split_remainder(5) == 0)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_toxicity, op2_mixing, op3_simhash_near_dedup, op4_secret_scan, op5_nearest_vectors, op6_quality, op7_byte_bpe, op8_exact_dedup, op9_license_scan, op10_language_id)}


SQL: dict[str, str] = {
    "op8_exact_dedup": r"""
WITH d AS (SELECT doc_id, length(coalesce(text, '')) AS n, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS s FROM documents),
r AS (SELECT doc_id, s, count(*) OVER (PARTITION BY s) AS group_size, first_value(doc_id) OVER (PARTITION BY s ORDER BY n DESC, doc_id) AS keep_id FROM d)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, s AS text_sha256 FROM r""",
}


def _either(word: str) -> str:
    """A pattern for a word's letters in either case, ASCII only."""
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


def secret_scan_sql() -> str:
    """The scan of op4 over DuckDB's own regular expressions and lists; no ledger."""
    from dcmine.llm.secret_scan import BASE_RULES, RULES

    words = "|".join(map(_either, ("password", "passwd", "secret", "token"))) + f"|{_either('api')}_?{_either('key')}"
    assign = f"""({words})["']?\\x20*[:=]\\x20*["']?([A-Za-z0-9+/_.=-]+)"""
    patterns = [(assign if r.kind == "assign" else r.pattern).replace("'", "''") for r in RULES]
    hits = " UNION ALL ".join(f"SELECT doc_id, {i} AS nth, '{r.kind}' AS kind, regexp_extract_all(t, '{p}') AS hits, string_split_regex(t, '{p}') AS gaps FROM d" for i, (r, p) in enumerate(zip(RULES, patterns)))
    size = lambda xs: f"coalesce(list_sum(list_transform({xs}, lambda x: length(x))), 0)"
    span = "kind || ':' || CAST(start AS BIGINT) || ':' || CAST(stop AS BIGINT)"
    counts = ", ".join(f"count(*) FILTER (kind = '{r.kind}') AS n_{r.kind}" for r in BASE_RULES)
    return (
        f"WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), h AS ({hits}), e AS (SELECT *, unnest(range(1, len(hits) + 1)) AS i FROM h WHERE len(hits) > 0),"
        f" s AS (SELECT doc_id, nth, kind, hits[i] AS hit, {size('gaps[1:i]')} + CASE WHEN i > 1 THEN {size('hits[1:i - 1]')} ELSE 0 END AS start FROM e),"
        f" f AS (SELECT doc_id, nth, kind, start, start + length(hit) AS stop FROM s WHERE nth > 0 OR length(regexp_extract(hit, '{patterns[0]}', 2)) >= 8)"
        f" SELECT d.doc_id, {counts}, sha256(coalesce(string_agg({span}, ',' ORDER BY start, nth) FILTER (nth < {len(BASE_RULES)}), '')) AS base_sha256,"
        f" coalesce(string_agg({span}, ',' ORDER BY start, nth), '') AS spans FROM d LEFT JOIN f ON d.doc_id = f.doc_id GROUP BY d.doc_id"
    )


def oracle_sql() -> dict[str, str]:
    return SQL | {"op4_secret_scan": secret_scan_sql()}
