"""The engine's functions for SQL: a vectorised one, a table function, and expressions."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from idlink.operators.dom import parsed


@F.arrow_udf(T.StringType())
def shape_of(text: pa.Array) -> pa.Array:
    """Letters become A, digits 9; the twin of operators.tokens.shape."""
    return pc.replace_substring_regex(pc.replace_substring_regex(text, r"\p{L}", "A"), r"\p{N}", "9")


@F.pandas_udf(T.DoubleType())
def mass_median(size: pd.Series) -> float:
    """The size at which the largest, taken together, hold half of the sum."""
    ordered = size.sort_values(ascending=False)
    before = ordered.cumsum() - ordered
    return float(ordered[2 * before < ordered.sum()].min()) if len(ordered) else float("nan")


@F.udtf(returnType=T.StructType([T.StructField("place", T.IntegerType()), T.StructField("text", T.StringType())]))
class PageLeaves:
    """The textual leaves of a page."""

    def eval(self, html: str):
        for place, (text, _) in enumerate(parsed(html)):
            yield place, text


def register(spark: SparkSession) -> None:
    """token_rarity, edge_trust, tokenise (expressions), shape_of and page_leaves, under these names."""
    spark.udf.register("shape_of", shape_of)
    spark.udtf.register("page_leaves", PageLeaves)
    for text in (
        "token_rarity(pages DOUBLE, n DOUBLE) RETURNS DOUBLE RETURN ln(n / pages)",
        "edge_trust(lost INT, reused INT) RETURNS DOUBLE RETURN 1.0D / (1 + lost + reused)",
        r"tokenise(text STRING) RETURNS ARRAY<STRING> RETURN filter(split(text, '[^\\p{L}\\p{N}]+'), t -> t <> '')",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
