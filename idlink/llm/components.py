"""Connected components of an edge table, by alternating stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from idlink.llm.common import checkpointed


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node and component (its smallest node), for every node of edges (a long, b long).

    Each round links every node's larger neighbours to the smallest node it
    sees, then its smaller ones and itself; trees of depth one are left, in a
    number of rounds that grows with the logarithm of the graph's diameter.
    Rounds are written to the checkpoint folder; only a count and a checksum
    come to the driver.  RuntimeError is raised where `most_rounds` come before
    the end.
    """

    def canonical(df: DataFrame) -> DataFrame:
        return df.where(F.col("a") != F.col("b")).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()

    def least(df: DataFrame) -> DataFrame:
        return df.groupBy("node").agg(F.min("near").alias("near"))

    def mark(df: DataFrame):
        return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())

    edges = checkpointed(canonical(edges))
    seen = mark(edges)
    for _ in range(most_rounds if seen[0] else 0):
        both = edges.select(F.col("a").alias("node"), F.col("b").alias("near")).unionByName(edges.select(F.col("b").alias("node"), F.col("a").alias("near")))
        low = least(both).select("node", F.least("node", "near").alias("low"))
        large = both.where(F.col("near") > F.col("node")).join(low, "node").select(F.col("low").alias("a"), F.col("near").alias("b"))
        edges = checkpointed(canonical(large))
        up = edges.select(F.col("b").alias("node"), F.col("a").alias("near"))
        low = least(up).withColumnRenamed("near", "low")
        small = up.join(low, "node").select(F.col("low").alias("a"), F.explode(F.array("near", "node")).alias("b"))
        edges = checkpointed(canonical(small))
        now = mark(edges)
        if now == seen:
            break
        seen = now
    else:
        if seen[0]:
            raise RuntimeError(f"components aren't stable after {most_rounds} rounds")
    return edges.select(F.col("b").alias("node"), F.col("a").alias("component")).unionByName(edges.select(F.col("a").alias("node"), F.col("a").alias("component"))).distinct()
