"""Catalogue pages: a view of lineitem and part as pages of many sites, with known truth.

A page is a supplier's part; a section is a supplier and a part type.  Each of
a page's regions exercises one case: identifiers in a long headline, in a
sparse field, in a field that most pages lack; a template text; a box of
related items; a local number; a locally rare but globally common note.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from idlink.sources.tables import table

REGIONS = ("headline", "spec", "used", "banner", "related", "sku", "note")
#: Regions whose text names the page's own product.
GOLDEN = ("headline", "spec")
#: The layout of rendered pages: (region, element, class).
LAYOUT = (("banner", "div", "banner"), ("headline", "h1", ""), ("spec", "p", "spec"), ("used", "p", "used"), ("sku", "em", ""), ("note", "small", ""), ("related", "li", ""))


def gid(k: Column) -> Column:
    return F.concat(F.lit("G"), F.upper(F.substring(F.md5(F.concat(F.lit("g"), k.cast("string"))), 1, 7)))


def pages(spark: SparkSession, sf_dir: str, full: bool = False, clash: bool = False, hard: bool = False, noise: bool = False, dealt: bool = False) -> DataFrame:
    """One row a page: section, page_id, site, truth, gid and the texts of its regions (null where it has none).

    full: all supplier parts, not thinned to head and tail; clash: identifiers
    that stand for several products; hard: a region naming a neighbour; noise:
    three in ten pages list other products; dealt: a section's pages are
    brought to one task, while they are but keys and the part's own columns.
    """
    sold = table(spark, sf_dir, "lineitem", ["l_suppkey", "l_partkey"]).select(F.col("l_suppkey").alias("s"), F.col("l_partkey").alias("k"))
    if not full:
        sold = sold.where(F.col("k") % (1 + F.col("s") % 20) == 0)
    sold = sold.repartition("k").distinct()
    part = table(spark, sf_dir, "part", ["p_partkey", "p_name", "p_brand", "p_type", "p_size"])
    n = part.agg(F.count("*").alias("n"))
    s, k = F.col("s"), F.col("k")
    code = F.when(k % 10 == 0, k % 97).otherwise(k) if clash else k
    rows = sold.join(part, k == F.col("p_partkey")).select("s", "k", "p_name", "p_brand", "p_type", "p_size", F.concat_ws(":", s.cast("string"), "p_type").alias("section"))
    if dealt:
        rows = rows.repartition("section")
    rows = rows.crossJoin(F.broadcast(n)).withColumn("gid", gid(code))
    local = (31 * k + 17 * s) % 997 if clash else (7919 * k + 104729 * s) % 999983
    text = {
        "headline": F.concat_ws(" ", "p_name", "p_brand", F.when((7 * k + 13 * s) % 100 >= 9, F.col("gid"))),
        "spec": F.when((k + s) % 3 != 0, F.concat(F.lit("model "), F.col("gid"))),
        "used": F.when((3 * k + s) % 5 < 2, F.concat(F.lit("Refurbished "), F.col("gid"))),
        "banner": F.concat(F.lit("free shipping from "), s.cast("string")),
        "related": F.concat(F.lit("see also "), gid((13 * s + k % 3) % F.col("n"))),
        "sku": F.concat(F.lit("ref L"), local.cast("string")),
        "note": F.when((11 * k + s) % 4 == 0, F.lit("accessories pack")).otherwise(F.concat(F.lit("fits "), "p_type", F.lit(" size "), F.col("p_size").cast("string"))),
    }
    if noise:
        others = F.concat_ws(" ", *(gid((k + 37 * i) % F.col("n")) for i in range(1, 11)))
        text["headline"] = F.when((31 * k + s) % 10 < 3, others).otherwise(text["headline"])
    if hard:
        text["neighbour"] = F.concat(F.lit("see also "), gid((k + 1) % F.col("n")))
    return rows.select("section", (s * 1_000_000_000 + k).alias("page_id"), s.alias("site"), k.alias("truth"), "gid", "p_name", "p_brand", "p_type", "p_size", *(t.alias(r) for r, t in text.items()))


def applied(pages: DataFrame, regions: tuple[str, ...] = REGIONS) -> DataFrame:
    """Every region as a rule of its section, applied to all its pages: section, rule_id, region, page_id, text (null: nothing there)."""
    return unnested(nested(pages, regions))


def nested(pages: DataFrame, regions: tuple[str, ...] = REGIONS, keep: tuple[str, ...] = ()) -> DataFrame:
    """What applied() gives, a row a page: section, page_id, the columns to keep and texts, an array of region and text."""
    return pages.select("section", "page_id", *keep, F.array(*(F.struct(F.lit(r).alias("region"), F.col(r).alias("text")) for r in regions)).alias("texts"))


def unnested(pages: DataFrame) -> DataFrame:
    """What applied() gives, from what nested() gives."""
    return pages.select("section", "page_id", F.explode("texts").alias("r")).select("section", F.concat_ws("#", "section", "r.region").alias("rule_id"), F.col("r.region").alias("region"), "page_id", F.col("r.text").alias("text"))


def attributes(pages: DataFrame) -> DataFrame:
    """section, page_id and a map of attributes; sites spell the names in their own ways."""
    spelled = lambda name: F.concat(F.lit(name), F.when(F.col("site") % 3 == 0, F.lit("")).otherwise(F.concat(F.lit("_"), (F.col("site") % 7).cast("string"))))
    pairs = [F.lit("brand"), F.col("p_brand"), spelled("type"), F.col("p_type"), spelled("size"), F.col("p_size").cast("string"), spelled("name"), F.col("p_name")]
    return pages.select("section", "page_id", F.create_map(*pairs).alias("attrs"))


def microdata(pages: DataFrame) -> DataFrame:
    """page_id, section, prop and value of the annotated pages: one site in five."""
    prop = F.element_at(F.array(*map(F.lit, ("productID", "sku", "mpn", "model", "gtin13"))), (F.col("site") % 5 + 1).cast("int"))
    return pages.where(F.conv(F.substring(F.md5(F.concat(F.lit("m"), F.col("site").cast("string"))), 1, 4), 16, 10).cast("long") % 5 == 0).select("page_id", "section", prop.alias("prop"), F.col("gid").alias("value"))


def rendered(pages: DataFrame, layout: tuple = LAYOUT) -> DataFrame:
    """page_id, section and html of each page; a site's template decides the element around the regions."""
    wrap = F.element_at(F.array(F.lit("article"), F.lit("section"), F.lit("main")), (F.col("site") % 3 + 1).cast("int"))
    one = lambda r, tag, cls: F.when(F.col(r).isNotNull(), F.concat(F.lit(f"<{tag} class=\"{cls}\">" if cls else f"<{tag}>"), F.col(r), F.lit(f"</{tag}>"))).otherwise("")
    body = F.concat(*(one(*x) for x in layout))
    return pages.select("page_id", "section", F.concat(F.lit("<html><body><"), wrap, F.lit(">"), body, F.lit("</"), wrap, F.lit("></body></html>")).alias("html"))
