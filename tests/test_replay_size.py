"""What replays of policies write and read."""

from idlink.operators import explore
from idlink.plans import methods, state

SF = "/root/testdata/sf0.001"


def test_words_are_those_that_can_be_keywords(spark):
    replay = methods._Replay(spark, SF)
    asked = {r["ident"] for r in replay.candidates.select("ident").union(replay.seeds.select("ident")).distinct().collect()}
    words = replay.words.collect()
    assert words and {w["token"] for w in words} <= asked and len(words) == len(set(words))
    every = methods._tokens(spark, SF).select("token", "section", "page_id").distinct().collect()
    assert {tuple(w) for w in words} == {tuple(w) for w in every if w["token"] in asked}


def test_a_round_writes_only_what_it_adds(spark, monkeypatch):
    written = []
    monkeypatch.setattr(explore, "stored", lambda df: written.append(df.count()) or state.stored(df))
    hits = lambda *rows: spark.createDataFrame(rows, "section string, page_id long")
    seen = explore._gathered(None, hits(("a", 1), ("a", 2), ("b", 3)), None, 1)
    done = spark.createDataFrame([("a",)], "section string")
    seen = explore._gathered(seen, hits(("a", 4), ("b", 3), ("c", 5)), done, 2)
    assert written == [3, 2]
    assert {tuple(r) for r in explore.matches(explore._outside(seen, done)).collect()} == {("b", 1), ("c", 1)}
    seen = explore._gathered(seen, hits(("b", 6)), done, explore.TOGETHER)
    assert sorted(map(tuple, seen.collect())) == [("b", 3), ("b", 6), ("c", 5)]


def test_filter_quality_writes_no_long_table_as_rows(spark, monkeypatch):
    monkeypatch.setattr(methods, "materialised", None)
    assert methods.QUERIES["filter_quality"](spark, SF).count() == 4 * len(methods.NOISES)


def test_an_index_finds_what_its_words_have_and_stays_where_it_is(spark, monkeypatch):
    """Tokens of more pages than a row holds come in several rows; a search deals out its keywords alone."""
    monkeypatch.setattr(explore, "ROW", 3)
    words = spark.createDataFrame([(t, f"s{p % 4}", p) for t, n in (("a", 1), ("b", 20), ("c", 4)) for p in range(n)], "token string, section string, page_id long")
    asked = words.groupBy("token").count().withColumnRenamed("count", "pages")
    index = explore.Index(words, asked)
    assert index.table.count() > 5 and sorted(index.rows().collect()) == sorted(words.collect())
    keywords = spark.createDataFrame([("b",), ("c",), ("b",), ("z",)], "ident string")
    assert sorted(explore.search(index, keywords).collect()) == sorted(words.where("token in ('b', 'c')").collect())
    plan = index.table.join(asked.hint("shuffle_hash"), "token", "left_semi")._jdf.queryExecution().executedPlan().toString()
    assert "Scan ExistingRDD" in plan and plan.count("Exchange hashpartitioning(token") == 1


def test_popularity_is_read_once_a_section(spark, monkeypatch):
    """A round counts the sections that it admits, and not once more those of the rounds before."""
    names = [(f"s{i}", i, name) for i in range(6) for name in (f"i{i}", f"i{i + 1}")]
    rows = spark.createDataFrame(names, "section string, page_id long, ident string")
    sizes = rows.groupBy("section").agg({"page_id": "count"}).selectExpr("section", "1L as n_pages")
    counted, plain = [], explore.popularity
    monkeypatch.setattr(explore, "popularity", lambda df, by="sections": counted.append(df.count()) or plain(df, by))
    found, _ = explore.replay(rows.withColumnRenamed("ident", "token"), rows, sizes, spark.createDataFrame([("i0",)], "ident string"), explore.EvidenceFirst(k=10, min_hits=1), 1, 30, True)
    assert found.select("section").distinct().count() == 6 and counted == [2] * 6
