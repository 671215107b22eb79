"""Tokens and their rarity in the whole collection."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What parts tokens: all but letters and digits.
PARTING = r"[^\p{L}\p{N}]+"
#: What is left between: runs of letters and digits.
TOKEN = r"[\p{L}\p{N}]+"


def split(text: Column, pattern: str = PARTING, fold: bool = False) -> Column:
    text = F.lower(text) if fold else text
    if pattern == PARTING:  # F.split compiles its pattern anew for each text
        return F.regexp_extract_all(text, F.lit(TOKEN), F.lit(0))
    return F.filter(F.split(text, pattern), lambda t: t != "")


def exploded(applied: DataFrame, distinct: bool = True) -> DataFrame:
    """A row for each token of each region's text: section, rule_id, page_id, token."""
    tokens = split(F.col("text"))
    return applied.where(F.col("text").isNotNull()).select("section", "rule_id", "page_id", F.explode(F.array_distinct(tokens) if distinct else tokens).alias("token"))


def document_frequency(tokens: DataFrame, scope: str = "page") -> DataFrame:
    """token, the number of pages (scope `region`: of regions of pages) that have it, and of its occurrences."""
    unit = {"page": ["page_id"], "region": ["rule_id", "page_id"]}[scope]
    return tokens.groupBy("token").agg(F.count_distinct(*unit).alias("pages"), F.count("*").alias("occurrences"))


def page_words(pages: DataFrame, never: Iterable[str] = ()) -> DataFrame:
    """section, page_id and the distinct tokens, but for those never asked for, of pages that come as a row each (texts: region, text)."""
    held = F.flatten(F.transform("texts", lambda x: F.coalesce(split(x["text"]), F.array().cast("array<string>"))))
    if never:
        held = F.filter(held, lambda t: ~t.isin(sorted(never)))
    return pages.select("section", "page_id", F.explode(F.array_distinct(held)).alias("token"))


def page_frequency(pages: DataFrame) -> DataFrame:
    """token and the number of pages that have it, of pages as for page_words(): a page counts itself once, before any row moves."""
    return page_words(pages).groupBy("token").agg(F.count("*").alias("pages"))


def rarity(frequency: DataFrame, n_pages: DataFrame | int, count: str = "pages") -> DataFrame:
    """The logarithm of collection size over frequency, by pages or by occurrences."""
    if isinstance(n_pages, int):
        n_pages = frequency.sparkSession.range(1).select(F.lit(n_pages).alias("n_pages"))
    return frequency.crossJoin(F.broadcast(n_pages)).select("token", "pages", "occurrences", F.ln(F.col("n_pages") / F.col(count)).alias("rarity"))


def collection_size(applied: DataFrame, scope: str = "page") -> DataFrame:
    """The number of pages, or of regions that have a text."""
    if scope == "region":
        return applied.where(F.col("text").isNotNull()).agg(F.count_distinct("rule_id", "page_id").alias("n_pages"))
    return applied.agg(F.count_distinct("page_id").alias("n_pages"))


def postings(applied: DataFrame) -> DataFrame:
    """Inverted index: token, section, page_id, rule_id."""
    return exploded(applied).select("token", "section", "page_id", "rule_id")


def shape(token: Column) -> Column:
    """Letters become A, digits 9."""
    return F.regexp_replace(F.regexp_replace(token, r"\p{L}", "A"), r"\p{N}", "9")
