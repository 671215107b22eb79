"""Sharding by proportional stratified interleaving, with DataFrame functions alone.

Rows are shuffled within each source by a seeded hash and ranked there; sorting
all rows by rank over source size deals every source evenly along one line,
which is cut into runs of equal length.  Each source starts at a seeded phase,
so that many sources of a row or two spread along the line as well.  Both
rankings are made of a running sum over hash buckets, in two levels, and a row
number within a bucket, so that neither a hot source nor the whole table, nor
all of its buckets, ever meets in one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from idlink.llm.common import checkpointed

#: Rows of a bucket, about.
BUCKET_ROWS = 250


def _before(counts: DataFrame, keys: list[str], order: str, parts: int) -> DataFrame:
    """Rows in earlier buckets of the same keys, and in all of them; buckets are numbered below `parts`.

    Sums run over blocks of buckets and then within each block: no window has
    more rows than about the square root of `parts`.
    """
    width = max(1, int(parts**0.5))
    counts = counts.withColumn("block", F.floor(F.col(order) / width))
    blocks = counts.groupBy(*keys, "block").agg(F.sum("n").alias("held"))
    every = W.partitionBy(*keys)
    upto = every.orderBy("block").rowsBetween(W.unboundedPreceding, W.currentRow)
    blocks = blocks.select(*keys, "block", (F.sum("held").over(upto) - F.col("held")).alias("earlier"), F.sum("held").over(every).alias("all_rows"))
    running = W.partitionBy(*keys, "block").orderBy(order).rowsBetween(W.unboundedPreceding, W.currentRow)
    within = counts.withColumn("inside", F.sum("n").over(running) - F.col("n"))
    return within.join(blocks, [*keys, "block"]).select(*keys, order, (F.col("earlier") + F.col("inside")).alias("before"), "all_rows")


def _part(unit: Column, parts: int) -> Column:
    return F.least(F.floor(unit * parts), F.lit(parts - 1)).cast("long")


def sharded(docs: DataFrame, shards: int = 24, seed: int = 17, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """Every row's shard (0 to shards - 1) and slot, counts at most one apart.

    Returns doc_id, size (UTF-8 bytes of the text plus 8, a null text has
    none), text_crc32 (of the text's UTF-8, a null text's as of no bytes), law
    (`rows`), shard, slot (0, 1, ... within the shard) and grown_shard (null:
    the counts decide, not a key).  A null source is a source of its own; rows
    that repeat an id, or have none, are told apart by their text's checksum
    and size, and rows alike in all of these are interchangeable.  Texts of any
    length count by their size alone.  An empty table gives no rows; other
    columns are ignored.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = checkpointed(
        docs.select(
            F.col("doc_id").cast("long").alias("doc_id"),
            F.coalesce(F.concat(F.lit("="), F.col("source").cast("string")), F.lit("")).alias("stratum"),
            (F.octet_length(text) + 8).cast("long").alias("size"),
            F.crc32(F.encode(text, "UTF-8")).cast("long").alias("text_crc32"),
        ).withColumn("shuffled", F.xxhash64(F.lit(seed), "doc_id", "text_crc32", "size"))
    )
    total = rows.count()
    parts = max(1, -(-total // bucket_rows))
    unit = F.shiftrightunsigned("shuffled", 11).cast("double") / float(1 << 53)
    rows = rows.withColumn("bucket", _part(unit, parts))

    ties = [F.shiftrightunsigned("shuffled", 11), F.col("shuffled"), F.col("doc_id"), F.col("text_crc32"), F.col("size")]
    strata = _before(rows.groupBy("stratum", "bucket").agg(F.count("*").alias("n")), ["stratum"], "bucket", parts)
    phase = F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit("phase"), "stratum"), 11).cast("double") / float(1 << 53)
    rank = F.row_number().over(W.partitionBy("stratum", "bucket").orderBy(*ties))
    dealt = checkpointed(
        rows.withColumn("rank", rank)
        .join(strata, ["stratum", "bucket"])
        .withColumn("rank", F.col("rank") + F.col("before"))
        .select("doc_id", "size", "text_crc32", "stratum", "rank", ((F.col("rank") - phase) / F.col("all_rows")).alias("along"))
        .withColumn("run", _part(F.col("along"), parts))
    )
    runs = _before(dealt.groupBy("run").agg(F.count("*").alias("n")).withColumn("one", F.lit(1)), ["one"], "run", parts).drop("one")
    within = F.row_number().over(W.partitionBy("run").orderBy("along", "stratum", "rank"))
    at = F.col("before") + F.col("within") - 1
    line = dealt.withColumn("within", within).join(runs, "run").withColumn("at", at)
    shard = F.expr(f"(at * {shards}) div {max(total, 1)}")
    first = F.expr(f"(shard * {total} + {shards - 1}) div {shards}")
    slot = (F.col("at") - first).cast("long")
    return line.withColumn("shard", shard).select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("rows").alias("law"),
        F.col("shard").cast("int").alias("shard"),
        slot.alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )
