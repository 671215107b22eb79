"""Identifiers that mean different things in different places.

A reconstruction of this engine's own: identifiers that share many sections
with others are reliable, and one whose sections fall apart by such company
has several senses.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from idlink.operators.link import connected
from idlink.plans.state import materialised


#: Identifiers of a section that are paired in one task, about.
PART = 1000
#: Edges of an identifier that one task joins, at most.
LOCAL = 500_000


def _together(baskets: DataFrame, min_support: int, part: int = PART) -> DataFrame:
    """section and each two of its identifiers, ident_a < ident_b; identifiers of fewer sections than asked for go first.

    A large section's identifiers are dealt to parts by a hash, and each two
    parts meet under a key of their own, so that no key has more than a square
    of `part` pairs, about.
    """
    spread = baskets.groupBy("ident").agg(F.count("*").alias("n")).where(F.col("n") >= min_support)
    kept = baskets.join(spread.select("ident"), "ident", "left_semi")
    parts = kept.groupBy("section").agg(F.ceil(F.count("*") / part).cast("int").alias("parts"))
    dealt = kept.join(parts, "section").withColumn("own", F.pmod(F.xxhash64("ident"), F.col("parts")).cast("int"))
    a = dealt.select("section", "ident", F.col("own").alias("low"), F.explode(F.sequence("own", F.col("parts") - 1)).alias("high"))
    b = dealt.select("section", F.col("ident").alias("other"), F.explode(F.sequence(F.lit(0), "own")).alias("low"), F.col("own").alias("high"))
    both = a.join(b, ["section", "low", "high"]).where((F.col("low") < F.col("high")) | (F.col("ident") < F.col("other")))
    return both.select("section", F.least("ident", "other").alias("ident_a"), F.greatest("ident", "other").alias("ident_b"))


def companions(baskets: DataFrame, min_support: int = 2, part: int = PART) -> DataFrame:
    """ident_a < ident_b and the number of sections that hold both."""
    pairs = _together(baskets.select("section", "ident").distinct(), min_support, part).groupBy("ident_a", "ident_b")
    return pairs.agg(F.count("*").alias("n_sections")).where(F.col("n_sections") >= min_support)


def reliable(pairs: DataFrame, min_companions: int = 1) -> DataFrame:
    """Identifiers with enough companions, and how many."""
    ends = F.explode(F.array("ident_a", "ident_b")).alias("ident")
    return pairs.select(ends).groupBy("ident").agg(F.count("*").alias("n_companions")).where(F.col("n_companions") >= min_companions)


def senses(baskets: DataFrame, pairs: DataFrame | None = None, min_support: int = 2) -> DataFrame:
    """ident, section and sense: sections of an identifier are of one sense if a companion, or a chain of them, joins them.

    pairs: what companions() gives; without it, those that it would give with
    min_support, found on the way.  A section without a companion of the
    identifier is a sense of its own.  The sense is named by its least section.

    Sections, in their order, and identifiers go by numbers.  All sections of a
    pair hang on the first of them, so that the graph of an identifier has its
    sections alone as nodes.
    """
    baskets = baskets.select("section", "ident").distinct()
    usable = F.col("section").isNotNull() & F.col("ident").isNotNull()
    unusable = baskets.where(~usable).select("ident", "section", F.col("section").alias("sense"))
    baskets = baskets.where(usable)
    number = lambda rows: materialised(rows.withColumn("at", F.monotonically_increasing_id()))
    sections = number(baskets.select(F.col("section").alias("name")).distinct().orderBy("name"))
    idents = number(baskets.select(F.col("ident").alias("name")).distinct())
    numbered = lambda rows, column, names: rows.withColumnRenamed(column, "name").join(names, "name").drop("name").withColumnRenamed("at", column)
    named = lambda rows, column, names: rows.withColumnRenamed(column, "at").join(names, "at").drop("at").withColumnRenamed("name", column)
    baskets = materialised(numbered(numbered(baskets, "section", sections), "ident", idents))
    both = _together(baskets, min_support if pairs is None else 1)
    if pairs is not None:
        coded = numbered(numbered(pairs.select("ident_a", "ident_b"), "ident_a", idents), "ident_b", idents)
        both = both.join(coded.select(F.least("ident_a", "ident_b").alias("ident_a"), F.greatest("ident_a", "ident_b").alias("ident_b")).distinct(), ["ident_a", "ident_b"], "left_semi")
    pair = W.partitionBy("ident_a", "ident_b")
    both = both.withColumns({"n": F.count("*").over(pair), "first": F.min("section").over(pair)}).where(F.col("n") >= (min_support if pairs is None else 1))
    edges = both.where("section <> first").select(F.explode(F.array("ident_a", "ident_b")).alias("ident"), "section", "first").distinct()
    found = _least_sections(materialised(edges))
    out = baskets.join(found, ["ident", "section"], "left").select("ident", "section", F.coalesce("sense", "section").alias("sense"))
    out = named(named(named(out, "ident", idents), "section", sections), "sense", sections)
    return out.select("ident", "section", "sense").unionByName(unusable)


def _least_sections(edges: DataFrame, most: int | None = None) -> DataFrame:
    """ident, section and sense, the least section joined with it, over the edges (ident, section, first) of each identifier.

    An identifier's edges are joined in one task, one identifier after the
    other; those of more than `most` (LOCAL) edges, by rounds over tables.
    """

    def run(batches):
        own, parent, held = None, {}, ([], [], [])

        def root(x):
            while parent[x] != x:
                parent[x] = x = parent[parent[x]]
            return x

        def end():
            held[0].extend([own] * len(parent))
            held[1].extend(parent)
            held[2].extend(map(root, parent))

        def batch():
            return pa.RecordBatch.from_arrays([pa.array(v, pa.int64()) for v in held], names=["ident", "section", "sense"])

        for b in batches:
            for ident, x, y in zip(*(b.column(c).to_pylist() for c in ("ident", "section", "first")), strict=True):
                if ident != own:
                    end()
                    own, parent = ident, {}
                parent.setdefault(x, x)
                parent.setdefault(y, y)
                x, y = root(x), root(y)
                parent[max(x, y)] = min(x, y)
            yield batch()
            for v in held:
                v.clear()
        end()
        yield batch()

    many = materialised(edges.groupBy("ident").agg(F.count("*").alias("n")).where(F.col("n") > (LOCAL if most is None else most)).select("ident"))
    some = not many.isEmpty()
    few = edges.join(many, "ident", "left_anti") if some else edges
    out = few.repartition("ident").sortWithinPartitions("ident").mapInArrow(run, "ident long, section long, sense long")
    if some:
        wide = edges.join(many, "ident", "left_semi")
        node = lambda c: F.concat_ws(":", "ident", F.lpad(F.col(c).cast("string"), 20, "0"))
        joined = connected(wide.select(node("section").alias("a"), node("first").alias("b")))
        part = lambda c, i: F.split_part(c, F.lit(":"), F.lit(i)).cast("long")
        out = out.unionByName(joined.select(part("node", 1).alias("ident"), part("node", 2).alias("section"), part("component", 2).alias("sense")))
    return out


def kind(candidates: DataFrame) -> DataFrame:
    """ident, n_sections and kind: `local` to one section or `global`."""
    return candidates.groupBy("ident").agg(F.count_distinct("section").alias("n_sections")).select("ident", "n_sections", F.when(F.col("n_sections") > 1, "global").otherwise("local").alias("kind"))
