"""Streams give what batches give."""

import pytest
from pyspark.sql import functions as F

from idlink.operators import tokens
from idlink.sources import catalog, tables
from idlink.streaming import streams

SF = "/root/testdata/sf0.001"


@pytest.fixture()
def folder(spark, tmp_path):
    spark.read.parquet(f"{SF}/events.parquet").orderBy("ts").repartitionByRange(3, "ts").write.parquet(str(tmp_path / "events"))
    return str(tmp_path / "events")


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_windows(spark, folder, tmp_path):
    batch = streams.timed(tables.table(spark, SF, "events"))
    for name, f in (("tumbling", lambda e: streams.tumbling(e, "1 hour")), ("sliding", lambda e: streams.tumbling(e, "1 hour", "30 minutes")), ("sessions", lambda e: streams.sessions(e, "30 minutes"))):
        stream = f(streams.timed(streams.arriving(spark, folder, files=3), "10 minutes"))
        assert rows(streams.finish(stream, f"w_{name}", str(tmp_path / name), "complete")) == rows(f(batch))


def test_late_rows_are_dropped(spark, tmp_path):
    write = lambda name, ts: spark.createDataFrame([(i, t) for i, t in enumerate(ts)], "event_id long, at string").select("event_id", F.col("at").cast("timestamp_ntz").alias("ts"), F.lit(1).cast("long").alias("user_id"), F.lit("x").alias("event_type"), F.lit(1.0).alias("value"), F.lit("{}").alias("props")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    import time

    for batch in (["2024-01-01 00:10:00"], ["2024-01-01 05:00:00"], ["2024-01-01 06:00:00"], ["2024-01-01 00:20:00", "2024-01-01 09:00:00"], ["2024-01-01 12:00:00"]):
        write("f", batch)
        time.sleep(1.1)
    stream = streams.tumbling(streams.timed(streams.arriving(spark, str(tmp_path / "in")), "1 hour"), "1 hour")
    found = {str(r["start"])[11:16]: r["n"] for r in streams.finish(stream, "late", str(tmp_path / "c")).collect()}
    assert found.get("00:00") == 1 and "05:00" in found


def test_duplicates(spark, folder, tmp_path):
    twice = streams.arriving(spark, folder, files=3)
    out = streams.finish(streams.once(streams.timed(twice.union(twice), "365 days")), "dups", str(tmp_path / "c"))
    assert out.count() == tables.table(spark, SF, "events").count()


def test_continuous_search(spark, tmp_path):
    pages = catalog.pages(spark, SF).select("page_id", "section", F.col("headline").alias("text"))
    pages.repartition(2).write.parquet(str(tmp_path / "pages"))
    keys = catalog.pages(spark, SF).where("truth % 7 = 0").select(F.col("gid").alias("ident")).distinct()
    stream = streams.continuous_search(streams.arriving(spark, str(tmp_path / "pages"), "page_id long, section string, text string"), keys)
    assert rows(streams.finish(stream, "hits", str(tmp_path / "c"))) == rows(streams.continuous_search(pages, keys))


def test_interval_join(spark, folder, tmp_path):
    def split(e):
        e = streams.timed(e, "10 minutes")
        return e.where("event_type = 'click'"), e.where("event_type = 'purchase'")

    live = streams.near_in_time(split(streams.arriving(spark, folder, files=3))[0], split(streams.arriving(spark, folder, files=3))[1])
    batch = streams.near_in_time(*split(tables.table(spark, SF, "events")))
    assert rows(streams.finish(live, "near", str(tmp_path / "c"))) == rows(batch)


def test_state_of_identifiers(spark, tmp_path):
    pages = catalog.pages(spark, SF).select(F.col("gid").alias("ident"), "section")
    pages.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = streams.ident_counter(streams.arriving(spark, str(tmp_path / "in"), "ident string, section string"))
    found = streams.finish(stream, "idents", str(tmp_path / "c"), "update").groupBy("ident", "part").agg(F.max("n_sections").alias("n")).groupBy("ident").agg(F.sum("n"))
    assert rows(found) == rows(pages.groupBy("ident").agg(F.count_distinct("section")))


def test_frequency_refresh(spark, tmp_path):
    words = tokens.exploded(catalog.applied(catalog.pages(spark, SF))).select("token", "page_id").distinct()
    # a page's tokens, and some rows twice, come in several batches
    words.union(words.where("page_id % 2 = 0")).repartition(3).write.parquet(str(tmp_path / "in"))
    put = streams.refresh_frequency(spark, str(tmp_path / "df"))
    streams.arriving(spark, str(tmp_path / "in"), "token string, page_id long").writeStream.foreachBatch(put).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    assert rows(streams.frequency(spark, str(tmp_path / "df"))) == rows(words.groupBy("token").agg(F.count_distinct("page_id")))


def test_sources_and_sinks(spark, tmp_path):
    (tmp_path / "bad").write_text('{"a": 1}\nnot json\n{"a": 3}\n')
    lines = tables.lenient_json(spark, str(tmp_path / "bad"), "a long").collect()
    assert sorted(r["a"] for r in lines if r["a"] is not None) == [1, 3] and sum(r["_corrupt_record"] is not None for r in lines) == 1
    assert tables.archives(spark, str(tmp_path / "bad")).first()["length"] == 27
    df = spark.range(100).selectExpr("id", "id % 3 as k")
    tables.write_partitioned(df, str(tmp_path / "p"), "k")
    tables.write_partitioned(df.where("k = 1"), str(tmp_path / "p"), "k")
    assert tables.partitioned(spark, str(tmp_path / "p")).count() == 100
    for _ in range(2):
        tables.write_round(df, str(tmp_path / "r"), 1)
    assert spark.read.parquet(str(tmp_path / "r")).count() == 100
    a = tables.write_bucketed(df, "bucketed_a", "k", 4)
    plan = a.groupBy("k").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange hashpartitioning" not in plan
