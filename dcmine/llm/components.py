"""Connected components of a link table, by alternating large-star and small-star rounds written to the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from dcmine.llm.common import written


def _both_ways(links: DataFrame) -> DataFrame:
    return links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _large_star(links: DataFrame) -> DataFrame:
    near = _both_ways(links)
    # Written, so that the join is between plain exchanges and the links of a node with very many can be split.
    least = written(near.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("root")), "link-roots")
    return near.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("root").alias("b")).where("a <> b")


def _small_star(links: DataFrame) -> DataFrame:
    """links with b < a."""
    least = written(links.groupBy("a").agg(F.min("b").alias("root")), "link-roots")
    moved = links.join(least, "a").where("b <> root").select(F.col("b").alias("a"), F.col("root").alias("b"))
    return moved.unionByName(least.select("a", F.col("root").alias("b")))


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(a, b) rows of integer ids -> (node, component), component being the smallest id reachable; nodes without links don't appear."""
    links = links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    links = written(links, "links")
    before = None
    for _ in range(most_rounds):
        links = written(_small_star(written(_large_star(links), "links")).distinct(), "links")
        mark = links.agg(F.count(F.lit(1)), F.expr("bit_xor(xxhash64(a, b))"), F.sum(F.expr("CAST(hash(b, a) AS BIGINT)"))).first()
        if mark == before:
            break
        before = mark
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    roots = links.select(F.col("b").alias("a"), "b").distinct()
    return links.unionByName(roots).select(F.col("a").alias("node"), F.col("b").alias("component"))
