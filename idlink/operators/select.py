"""One token for each region of each page: the candidate identifier."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from idlink.operators import rules
from idlink.operators.tokens import split
from idlink.plans.state import materialised

#: Tokens of the most pages that each task knows by heart; how many changes what is moved, never what is chosen.
COMMON = 512


def choose(tokens: DataFrame, frequency: DataFrame, basis: str = "collection") -> DataFrame:
    """section, rule_id, page_id, ident, pages: the rarest token; of equals the first in order.

    basis `collection` counts pages everywhere, `section` those of the page's
    own section alone (kept to compare with).  Rarity falls with the count of
    pages, so the smallest count decides, exactly.
    """
    if basis == "section":
        frequency = tokens.groupBy("section", "token").agg(F.count_distinct("page_id").alias("pages"))
        scored = tokens.join(frequency, ["section", "token"])
    else:
        scored = tokens.join(frequency.select("token", "pages"), "token")
    best = F.min(F.struct("pages", "token"))
    return scored.groupBy("section", "rule_id", "page_id").agg(best.alias("best")).select("section", "rule_id", "page_id", F.col("best.token").alias("ident"), F.col("best.pages").alias("pages"))


def validated(pages: DataFrame) -> DataFrame:
    """pages (section, page_id, texts of region and text) with the validated of their regions that have a text.

    Where they come hash-partitioned by section no row moves.
    """
    each = pages.select("section", F.explode("texts").alias("x")).select("section", F.col("x.region").alias("rule_id"), F.col("x.text").alias("text"))
    valid = rules.validate(each).groupBy("section").agg(F.collect_set("rule_id").alias("valid"))
    texts = F.filter("texts", lambda x: x["text"].isNotNull() & F.array_contains("valid", x["region"]))
    return pages.join(valid.hint("shuffle_hash"), "section").select("section", "page_id", texts.alias("texts"))


def choose_nested(pages: DataFrame, frequency: DataFrame, common: int = COMMON) -> DataFrame:
    """choose() for pages that come as a row each (section, page_id, texts of region and text), moving few rows.

    Of a region's tokens only those that may be its rarest meet their frequency,
    once for a page: the tokens that aren't among the `common` ones of the whole
    collection, or, where all are, the rarest of these.  Regions with one such
    token need no comparison after it.
    """
    frequency = materialised(frequency.select("token", "pages"))
    top = frequency.where(F.length("token") <= 64).orderBy(F.desc("pages"), "token").limit(common).collect()
    names = [r["token"] for r in sorted(top, key=lambda r: (r["pages"], r["token"].encode()))]
    known = F.array(*map(F.lit, names)).cast("array<string>")
    rare = lambda t: ~t.isin(names) if names else F.lit(True)
    words = F.transform("texts", lambda x: F.struct(x["region"].alias("region"), F.coalesce(F.array_distinct(split(x["text"])), F.array().cast("array<string>")).alias("held")))
    words = F.transform(words, lambda x: F.struct(x["region"].alias("region"), x["held"].alias("held"), F.filter(x["held"], rare).alias("rare")))
    least = lambda held: F.slice(known, F.array_min(F.transform(held, lambda t: F.array_position(known, t))).cast("int"), 1)
    best = F.transform(words, lambda x: F.struct(x["region"].alias("region"), F.when((F.size(x["rare"]) > 0) | (F.size(x["held"]) == 0), x["rare"]).otherwise(least(x["held"])).alias("best")))
    asked = pages.select("section", "page_id", best.alias("best"))
    asked = asked.select("*", F.explode(F.array_distinct(F.flatten(F.col("best.best")))).alias("token"))
    places = F.transform(F.filter("best", lambda x: F.array_contains(x["best"], F.col("token"))), lambda x: F.struct(x["region"].alias("region"), (F.size(x["best"]) == 1).alias("alone")))
    met = asked.select("section", "page_id", "token", places.alias("places")).join(frequency.hint("shuffle_hash"), "token")
    met = met.select("section", "page_id", "token", "pages", F.explode("places").alias("x")).select("section", "page_id", "token", "pages", "x.region", "x.alone")
    single = met.where("alone").select("section", "region", "page_id", F.col("token").alias("ident"), "pages")
    several = met.where("not alone").groupBy("section", "region", "page_id").agg(F.min(F.struct("pages", "token")).alias("best"))
    chosen = single.unionByName(several.select("section", "region", "page_id", F.col("best.token").alias("ident"), F.col("best.pages").alias("pages")))
    return chosen.select("section", F.concat_ws("#", "section", "region").alias("rule_id"), "page_id", "ident", "pages")


def rank(tokens: DataFrame, frequency: DataFrame, k: int) -> DataFrame:
    """The k rarest tokens of each region, with their places."""
    scored = tokens.join(frequency.select("token", "pages"), "token")
    place = F.row_number().over(W.partitionBy("rule_id", "page_id").orderBy("pages", "token"))
    return scored.withColumn("place", place).where(F.col("place") <= k).select("section", "rule_id", "page_id", "token", "pages", "place")


def by_rarity(candidates: DataFrame, max_pages: int | None = None, top_share: float | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """Distinct identifiers kept by rarity alone: under a count of pages, or the rarest share (within each value of `by`)."""
    idents = candidates.groupBy(*by, "ident").agg(F.min("pages").alias("pages"))
    if max_pages is not None:
        return idents.where(F.col("pages") <= max_pages)
    counts = idents.groupBy(*by, "pages").agg(F.count("*").alias("n"))
    upto = F.sum("n").over(W.partitionBy(*by).orderBy("pages").rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("n")
    total = F.sum("n").over(W.partitionBy(*by))
    cut = counts.select(*by, "pages", upto.alias("before"), total.alias("total")).where(F.col("before") < top_share * F.col("total")).select(*by, "pages")
    return idents.join(cut, [*by, "pages"], "left_semi")
