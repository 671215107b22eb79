import random

import pytest

from idlink.llm import string_tiling


def brute(doc, item, least):
    doc_marked, item_marked, covered = [False] * len(doc), [False] * len(item), 0
    while True:
        best = (0, 0, 0)
        for d in range(len(doc)):
            for i in range(len(item)):
                n = 0
                while d + n < len(doc) and i + n < len(item) and doc[d + n] == item[i + n] and not doc_marked[d + n] and not item_marked[i + n]:
                    n += 1
                if n > best[0]:
                    best = (n, d, i)
        if best[0] < least:
            return covered
        n, d, i = best
        doc_marked[d : d + n] = item_marked[i : i + n] = [True] * n
        covered += n


@pytest.mark.parametrize("seed", range(5))
def test_tiles_equal_exhaustive_greedy(seed):
    rng = random.Random(seed)
    for _ in range(200):
        doc, item = ([rng.randrange(4) for _ in range(rng.randrange(n))] for n in (30, 14))
        least = rng.randint(1, 4)
        if item:
            assert sum(n for *_, n in string_tiling.tiles(doc, item, least)) == brute(doc, item, least)


def test_pairs_left_out_change_nothing():
    """Coverage with pairs left out by their bound against exhaustive greedy over all pairs."""
    import pyarrow as pa

    rng = random.Random(8)
    texts = lambda n, size: [" ".join(rng.choice("abcd") for _ in range(rng.randrange(size))) for _ in range(n)]
    docs, bench = [*texts(60, 80), "", None], texts(25, 30)
    items = string_tiling.Items(list(range(25)), pa.array(bench), 5)
    for doc, of in zip(docs, items.coverage(pa.array(docs), 0.5), strict=True):
        # only words under shared seeds are tiled, so that the greedy order is that of the whole text
        every = {i: brute((doc or "").split(), b.split(), 5) / len(b.split()) for i, b in enumerate(bench) if len(b.split()) >= 5}
        most = max(every.values(), default=0)
        assert {i for i, c in of.items() if c >= 0.5} == {i for i, c in every.items() if c >= 0.5}
        assert max(of.values(), default=0) == pytest.approx(most)
        assert {i for i, c in of.items() if c == most} == {i for i, c in every.items() if c == most and most}


def test_unspaced_scripts(spark):
    item = "北京是中国的首都。上海是最大的城市，人口超过两千万。"
    docs = spark.createDataFrame([(1, f"前言：{item}后记"), (2, "北京是中国的首都"), (3, "กรุงเทพมหานครเป็นเมืองหลวง"), (4, "东京是日本的首都，大阪是商业城市。")], "doc_id long, text string")
    bench = spark.createDataFrame([(1, item), (2, "กรุงเทพมหานครเป็นเมืองหลวง")], "item_id long, text string")
    found = {r["doc_id"]: (r["contaminated"], r["item_id"]) for r in string_tiling.tested(docs, bench).collect()}
    assert found[1] == (True, 1) and found[3] == (True, 2) and not found[2][0] and not found[4][0]


def test_blocks_are_passes_of_their_own(spark):
    docs, bench = (spark.read.parquet(f"/root/testdata/sf0.001/{t}.parquet") for t in ("documents", "benchmark"))
    one, many = string_tiling.tested(docs, bench), string_tiling.tested(docs, bench, block_bytes=2000)
    assert "MapInArrow" not in many._jdf.queryExecution().optimizedPlan().toString()
    assert sorted(map(tuple, one.select(many.columns).collect())) == sorted(map(tuple, many.collect()))


def test_reordered_passages_and_odd_rows(spark, odd_docs, no_docs):
    item = "one two three four five six. Seven eight nine ten eleven twelve! Alpha beta gamma delta epsilon zeta"
    moved = "before ALPHA beta, gamma delta epsilon zeta and then seven eight nine ten eleven twelve but one two three four five six after"
    rows = [(1, moved), (2, "one two three four five six"), (3, None), (4, ""), (5, item), (6, "six five four three two one " * 5), (None, moved)]
    docs = spark.createDataFrame([(i, t, 1.0) for i, t in rows], "doc_id long, text string, coverage double")
    bench = spark.createDataFrame([(7, item, "x"), (8, "too short", "x"), (9, None, "x"), (3, item, "y")], "item_id long, text string, doc_id string")
    for block_bytes in (1 << 20, 60):
        found = {r["doc_id"]: r for r in string_tiling.tested(docs, bench, block_bytes=block_bytes).collect()}
        assert [found[i]["contaminated"] for i in (1, 2, 3, 4, 5, 6, None)] == [True, False, False, False, True, False, True]
        assert found[1]["coverage"] == 1 and found[1]["item_id"] == 3 and found[1]["n_items"] == 2
        assert found[2]["coverage"] == pytest.approx(6 / 18) and found[4]["item_id"] is None
    assert string_tiling.tested(odd_docs, bench.limit(0)).where("contaminated").count() == 0
    assert string_tiling.tested(odd_docs, bench).count() == odd_docs.count()
    assert string_tiling.tested(no_docs, bench).collect() == []


def test_passages_of_the_driver(spark):
    docs, bench = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "benchmark"))
    items = [" ".join(r["text"].split()) for r in bench.collect()]
    whole = {r["doc_id"] for r in docs.collect() if any(i in " ".join(r["text"].split()) for i in items)}
    found = {r["doc_id"] for r in string_tiling.tested(docs, bench).where("contaminated").collect()}
    assert whole and whole <= found and len(found) < 0.06 * docs.count()
