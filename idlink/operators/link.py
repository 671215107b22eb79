"""Linking pages that share an identifier."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from idlink.plans.state import materialised


def groups(candidates: DataFrame, senses: DataFrame | None = None) -> DataFrame:
    """ident, sense and the number of pages and sections of each group of linked pages."""
    rows = candidates.select("ident", "section", "page_id").distinct()
    rows = rows.join(senses, ["ident", "section"]) if senses is not None else rows.withColumn("sense", F.lit("all"))
    return rows.groupBy("ident", "sense").agg(F.count_distinct("page_id").alias("n_pages"), F.count_distinct("section").alias("n_sections"))


def counts(groups: DataFrame) -> DataFrame:
    """Page pairs of each group by n (n - 1) / 2: no pair is built."""
    return groups.select("ident", "sense", "n_pages", F.expr("n_pages * (n_pages - 1) div 2").alias("n_pairs"))


def pairs(candidates: DataFrame, senses: DataFrame | None = None) -> DataFrame:
    """page_a < page_b of the same identifier (and sense); for judging samples, where pairs themselves are wanted."""
    rows = candidates.select("ident", "section", "page_id").distinct()
    rows = rows.join(senses, ["ident", "section"]).select("ident", "sense", "page_id") if senses is not None else rows.select("ident", F.lit("all").alias("sense"), "page_id")
    rows = rows.distinct()
    a, b = rows.alias("a"), rows.alias("b")
    same = (F.col("a.ident") == F.col("b.ident")) & (F.col("a.sense") == F.col("b.sense")) & (F.col("a.page_id") < F.col("b.page_id"))
    return a.join(b, same).select(F.col("a.page_id").alias("page_a"), F.col("b.page_id").alias("page_b")).distinct()


def connected(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node and component (the least node) over the edges (a, b): neighbours take the least label, labels are followed to their own.

    RuntimeError is raised where `most_rounds` come before the end.
    """

    def canonical(df: DataFrame) -> DataFrame:
        return materialised(df.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())

    edges = canonical(edges)
    before = None
    for _ in range(most_rounds):
        # larger neighbours to the least one seen
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        star = both.where(F.col("b") > F.col("a")).join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        edges = canonical(star)
        # smaller neighbours, and the node, to the least of them
        least = edges.groupBy("a").agg(F.min("b").alias("m"))
        edges = canonical(edges.join(least, "a").select(F.explode(F.array("a", "b")).alias("a"), F.col("m").alias("b")))
        now = tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components aren't stable after {most_rounds} rounds")
    return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("component"))).distinct()


def partition(candidates: DataFrame, senses: DataFrame | None = None) -> DataFrame:
    """page_id and cluster_id: pages joined through any identifier they share, however far.

    Edges go from pages to identifiers, so that a popular one makes a star and
    no clique.
    """
    rows = candidates.select("ident", "section", "page_id").distinct()
    rows = rows.join(senses, ["ident", "section"]).withColumn("ident", F.concat_ws("|", "ident", "sense")) if senses is not None else rows
    found = connected(rows.select(F.concat(F.lit("p"), F.lpad(F.col("page_id").cast("string"), 20, "0")).alias("a"), F.concat(F.lit("t"), "ident").alias("b")))
    pages = found.where(F.col("node").startswith("p"))
    return pages.select(F.expr("cast(substring(node, 2) as bigint)").alias("page_id"), F.expr("cast(substring(component, 2) as bigint)").alias("cluster_id"))
