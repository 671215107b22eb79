"""Trusted identifiers to start from, and how keyword sets are thinned or spoilt for experiments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Annotated properties that carry identifiers (fixed values).
PROPERTIES = ("gtin8", "gtin12", "gtin13", "gtin14", "productID", "sku", "mpn", "model")


def draw(key: Column, salt: str) -> Column:
    """A number from 0 to 1 that depends on the key and the salt alone."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(salt), key)), 1, 8), 16, 10).cast("double") / float(1 << 32)


def from_microdata(annotations: DataFrame, share: float = 0.10, salt: str = "seed") -> DataFrame:
    """ident and role of the annotated identifiers: `seed` for a share of them, `heldout` for the rest."""
    idents = annotations.where(F.col("prop").isin(*PROPERTIES) & F.col("value").isNotNull()).select(F.col("value").alias("ident")).distinct()
    return idents.select("ident", F.when(draw(F.col("ident"), salt) < share, "seed").otherwise("heldout").alias("role"))


def subset(gold: DataFrame, share: float, salt: str = "subset") -> DataFrame:
    """A share of each section's correct identifiers."""
    return gold.where(draw(F.concat_ws("|", "section", "ident"), salt) < share)


def corrupt(keywords: DataFrame, tokens: DataFrame, share: float, salt: str = "noise") -> DataFrame:
    """keywords (section, ident) and, for each section, random tokens of its pages: `share` times as many as keywords, rounded up."""
    return corrupted(keywords, tokens, (share,), salt).drop("noise")


def corrupted(keywords: DataFrame, tokens: DataFrame, shares: tuple[float, ...], salt: str = "noise") -> DataFrame:
    """corrupt() at each of the shares, as column noise."""
    return spoilt(keywords, tokens, shares, salt).select("section", "ident", "right", F.explode("noises").alias("noise"))


def spoilt(keywords: DataFrame, tokens: DataFrame, shares: tuple[float, ...], salt: str = "noise") -> DataFrame:
    """What corrupted() gives, a row a keyword, with the shares at which it is one as an array, noises.

    Where keywords and tokens come hash-partitioned by section no row moves.
    """
    counts = keywords.groupBy("section").agg(F.count("*").alias("n"))
    wrong = tokens.select("section", F.col("token").alias("ident")).distinct().join(keywords.hint("shuffle_hash"), ["section", "ident"], "left_anti")
    apart = W.partitionBy(F.xxhash64("section"), "section")  # a number first, which sorts faster
    place = F.row_number().over(apart.orderBy(F.unhex(F.md5(F.concat_ws("|", F.lit(salt), "section", "ident"))), "ident"))
    every = F.array(*map(F.lit, shares)).cast("array<double>")
    added = wrong.join(counts.hint("shuffle_hash"), "section").withColumn("place", place)
    added = added.select("section", "ident", F.lit(False).alias("right"), F.filter(every, lambda s: F.col("place") <= F.ceil(s * F.col("n"))).alias("noises"))
    return keywords.select("section", "ident", F.lit(True).alias("right"), every.alias("noises")).unionByName(added.where(F.size("noises") > 0))
