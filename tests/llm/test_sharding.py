import zlib
from collections import Counter, defaultdict

import pytest

from idlink.llm import sharding


@pytest.mark.parametrize("bucket_rows", [7, 10_000])
def test_laws(odd_docs, bucket_rows):
    rows = sharding.sharded(odd_docs, 6, bucket_rows=bucket_rows).collect()
    assert len(rows) == odd_docs.count()
    counts = Counter(r["shard"] for r in rows)
    assert set(counts) <= set(range(6)) and max(counts.values()) - min(counts.get(s, 0) for s in range(6)) <= 1
    for s in counts:
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(counts[s]))
    expected = Counter((d["doc_id"], len((d["text"] or "").encode()) + 8, zlib.crc32((d["text"] or "").encode())) for d in odd_docs.collect())
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == expected
    assert {(r["law"], r["grown_shard"]) for r in rows} == {("rows", None)}
    again = sharding.sharded(odd_docs.repartition(5), 6, bucket_rows=bucket_rows).collect()
    place = lambda rs: sorted((str(r["doc_id"]), r["text_crc32"], r["shard"], r["slot"]) for r in rs)
    assert place(rows) == place(again)


def test_every_shard_has_the_mixture(spark):
    docs = spark.createDataFrame([(i, f"t{i}", "hot" if i % 3 == 0 else f"s{i % 7}") for i in range(3000)], "doc_id long, text string, source string")
    of = {r["doc_id"]: r["source"] for r in docs.collect()}
    shares = defaultdict(Counter)
    for r in sharding.sharded(docs, 10, bucket_rows=200).collect():
        shares[of[r["doc_id"]]][r["shard"]] += 1
    for source, by_shard in shares.items():
        assert max(by_shard.values()) - min(by_shard[s] for s in range(10)) <= 2, source


def test_sources_of_one_row_spread(spark):
    rows = [(i, f"t{i}", "hot" if i < 5000 else f"s{i}") for i in range(10_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    found = Counter(r["shard"] for r in sharding.sharded(docs, 10).collect() if r["doc_id"] >= 5000)
    assert min(found.values()) > 400 and max(found.values()) < 600 and len(found) == 10


def test_equals_a_plain_reference(spark):
    """Ranks, phases and cuts by sorting whole lists, with the shuffle's hashes taken from Spark."""
    docs = spark.createDataFrame([(i, f"text {i * i % 91}", ("a", "b", None, f"s{i % 13}")[i % 4]) for i in range(700)], "doc_id long, text string, source string")
    size = "octet_length(text) + 8"
    stratum = "coalesce(concat('=', source), '')"
    keys = docs.selectExpr("doc_id", f"{stratum} AS stratum", f"xxhash64(17, doc_id, cast(crc32(encode(text, 'UTF-8')) AS long), cast({size} AS long)) AS shuffled", f"xxhash64(17, 'phase', {stratum}) AS phase").collect()
    strata = defaultdict(list)
    for r in keys:
        strata[r["stratum"]].append(r)
    line = []
    unsigned = lambda x: x % (1 << 64)
    for name, rows in strata.items():
        for rank, r in enumerate(sorted(rows, key=lambda r: (unsigned(r["shuffled"]) >> 11, r["shuffled"], r["doc_id"])), 1):
            line.append(((rank - (unsigned(r["phase"]) >> 11) / (1 << 53)) / len(rows), name, rank, r["doc_id"]))
    expected, n = {}, len(line)
    for at, (*_, doc_id) in enumerate(sorted(line)):
        shard = at * 24 // n
        expected[doc_id] = (shard, at - -(-shard * n // 24))
    for bucket_rows in (9, 250, 5000):
        found = {r["doc_id"]: (r["shard"], r["slot"]) for r in sharding.sharded(docs, 24, bucket_rows=bucket_rows).collect()}
        assert found == expected


def test_few_rows_and_none(spark, no_docs):
    docs = spark.createDataFrame([(5, None, None)], "doc_id long, text string, source string")
    (row,) = sharding.sharded(docs).collect()
    assert (row["size"], row["text_crc32"], row["slot"]) == (8, 0, 0)
    assert sharding.sharded(no_docs).collect() == []
