"""Arriving pages and events: windows, joins, duplicates and state; each runs on batches too."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def arriving(spark: SparkSession, folder: str, schema: str = EVENTS, files: int = 1) -> DataFrame:
    """A stream of the Parquet files that come to a folder, some a batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def timed(events: DataFrame, late: str | None = None) -> DataFrame:
    """Events with `ts` as a timestamp, and a watermark if lateness is bounded."""
    events = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return events.withWatermark("ts", late) if late else events


def tumbling(events: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    """Events by type in windows of a width; sliding ones if a slide is given."""
    return events.groupBy(F.window("ts", width, slide or width).alias("w"), "event_type").agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    """Each user's runs of events with no pause as long as the gap."""
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def once(events: DataFrame, key: str = "event_id") -> DataFrame:
    """The first event of each key within the watermark."""
    return events.dropDuplicatesWithinWatermark([key])


def continuous_search(pages: DataFrame, keywords: DataFrame) -> DataFrame:
    """Arriving pages (page_id, section, text) that hold a keyword (ident): a stream joined to a table."""
    from idlink.operators.tokens import split

    words = pages.select("page_id", "section", F.explode(F.array_distinct(split(F.col("text")))).alias("ident"))
    return words.join(keywords.select("ident"), "ident")


def near_in_time(clicks: DataFrame, purchases: DataFrame, within: str = "15 minutes") -> DataFrame:
    """Purchases of a user after a click, both watermarked streams."""
    a = clicks.select(F.col("event_id").alias("click"), F.col("user_id").alias("who"), F.col("ts").alias("clicked"))
    b = purchases.select(F.col("event_id").alias("purchase"), "user_id", "ts")
    return a.join(b, (F.col("who") == F.col("user_id")) & (F.col("ts") >= F.col("clicked")) & (F.col("ts") <= F.col("clicked") + F.expr(f"interval {within}"))).select("click", "purchase")


def ident_counter(candidates: DataFrame, parts: int = 16) -> DataFrame:
    """How many sections have held each identifier (ident, section), updated as pages arrive.

    A popular identifier's sections are dealt to `parts` states by a hash; the
    latest n_sections of its parts add up.
    """

    def count(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen = set(state.get[0]) if state.exists else set()
        for b in batches:
            seen.update(b["section"])
        state.update((sorted(seen),))
        yield pd.DataFrame({"ident": [key[0]], "part": [key[1]], "n_sections": [len(seen)]})

    dealt = candidates.select("ident", "section", F.pmod(F.xxhash64("section"), F.lit(parts)).alias("part"))
    return dealt.groupBy("ident", "part").applyInPandasWithState(count, "ident string, part long, n_sections long", "sections array<string>", "update", GroupStateTimeout.NoTimeout)


def refresh_frequency(spark: SparkSession, folder: str):
    """For foreachBatch: adds a batch's tokens and their pages to the running table in `folder`, once per batch number.

    Each batch writes its own folder, so that a batch that runs again replaces
    what it wrote.  Pages are kept, not counts of them: a page's tokens may
    come in several batches.
    """

    def put(batch: DataFrame, n: int) -> None:
        batch.select("token", "page_id").distinct().write.mode("overwrite").parquet(f"{folder}/batch={n}")

    return put


def frequency(spark: SparkSession, folder: str) -> DataFrame:
    """The running table: pages of each token over all batches."""
    return spark.read.parquet(folder).groupBy("token").agg(F.count_distinct("page_id").alias("pages"))


def finish(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """All that is there now, run to its end into a table in memory; for tests and small reports."""
    stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.table(name)
