"""Other ways to find or link identifiers, to compare with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from idlink.operators.seeds import PROPERTIES
from idlink.operators.tokens import shape


def shape_filter(tokens: DataFrame, top_n: int) -> DataFrame:
    """Distinct tokens of the top_n most frequent shapes that have a digit."""
    shaped = tokens.select("token", shape(F.col("token")).alias("shape")).where(F.col("shape").contains("9")).distinct()
    top = shaped.groupBy("shape").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "shape").limit(top_n)
    return shaped.join(F.broadcast(top.select("shape")), "shape", "left_semi").select("token", "shape")


def microdata_only(annotations: DataFrame) -> DataFrame:
    """Identifiers that pages annotate."""
    return annotations.where(F.col("prop").isin(*PROPERTIES)).select("page_id", "section", F.col("value").alias("ident")).distinct()


def attr_match(attrs: DataFrame, min_shared: int) -> DataFrame:
    """Pages of different sections that agree on attributes; a value that many pages have costs the square of their number."""
    rows = attrs.select("page_id", "section", F.explode("attrs").alias("attr", "value"))
    a, b = rows.alias("a"), rows.alias("b")
    same = (F.col("a.attr") == F.col("b.attr")) & (F.col("a.value") == F.col("b.value")) & (F.col("a.page_id") < F.col("b.page_id")) & (F.col("a.section") != F.col("b.section"))
    return a.join(b, same).groupBy(F.col("a.page_id").alias("page_a"), F.col("b.page_id").alias("page_b")).agg(F.count("*").alias("shared")).where(F.col("shared") >= min_shared)


def attr_classes(attrs: DataFrame, size: int) -> DataFrame:
    """What attr_match links where pages have `size` attributes and must share them all: classes of equal attributes.

    page_b, its section and the least page of its class, page_a (itself
    included), with the class's pages and its pairs of pages across sections,
    which are counted and not built.
    """
    full = F.map_filter("attrs", lambda a, v: v.isNotNull())
    rows = attrs.select("page_id", "section", F.array_sort(F.map_entries(full)).alias("held")).where(F.size("held") == size)
    inside = rows.groupBy("held", "section").agg(F.count("*").alias("n"), F.min("page_id").alias("least"))
    classes = inside.groupBy("held").agg(F.min("least").alias("page_a"), F.sum("n").alias("n_pages"), F.sum(F.expr("n * (n - 1) div 2")).alias("inside"))
    return rows.join(classes, "held").select("page_a", F.col("page_id").alias("page_b"), "section", "n_pages", (F.expr("n_pages * (n_pages - 1) div 2") - F.col("inside")).alias("n_pairs"))


def attr_match_cost(attrs: DataFrame) -> DataFrame:
    """How many pairs attr_match would compare, by attribute name, without comparing them."""
    rows = attrs.select("page_id", F.explode("attrs").alias("attr", "value"))
    sizes = rows.groupBy("attr", "value").agg(F.count("*").alias("n"))
    return sizes.groupBy("attr").agg(F.sum(F.expr("n * (n - 1) div 2")).alias("pairs"), F.count("*").alias("values"))


def head_only(candidates: DataFrame, classes: DataFrame) -> DataFrame:
    """Candidates of head sections alone."""
    return candidates.join(classes.where(F.col("class") == "head").select("section"), "section", "left_semi")
