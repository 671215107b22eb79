"""Sections: the pages of one category of one site."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

_URL = r"(?s)^[^:/?#]+://([^/?#]*)/?([^/?#]*)"


def assign(pages: DataFrame, by: str | Column = "host_path") -> DataFrame:
    """`pages` with host, category and section; by `host_path` (host and first path part), `host`, or an expression."""
    host, first = F.regexp_extract("url", _URL, 1), F.regexp_extract("url", _URL, 2)
    section = {"host_path": F.concat_ws("/", host, first), "host": host}.get(by, by) if isinstance(by, str) else by
    return pages.withColumns({"host": host, "category": first, "section": section})


def sizes(pages: DataFrame) -> DataFrame:
    return pages.groupBy("section").agg(F.count("*").alias("n_pages"))


def head_tail(sizes: DataFrame, mass: str = "n_pages", key: str = "section") -> DataFrame:
    """Head are the largest that together hold half of the mass; those as large as the last of these count too.

    The running sum is over the few distinct sizes, not over the rows.
    """
    by_size = sizes.groupBy(mass).agg((F.count("*") * F.col(mass)).alias("held"))
    above = F.sum("held").over(W.orderBy(F.desc(mass)).rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("held")
    total = F.sum("held").over(W.partitionBy())
    cut = by_size.select(mass, above.alias("above"), total.alias("total")).where(2 * F.col("above") < F.col("total")).agg(F.min(mass).alias("threshold"))
    return sizes.crossJoin(F.broadcast(cut)).select(key, mass, F.when(F.col(mass) >= F.col("threshold"), "head").otherwise("tail").alias("class"))
