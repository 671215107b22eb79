import random
import re
from collections import Counter, defaultdict

import pytest

from idlink.llm import shingle_join
from idlink.llm.components import components


def shingle_set(text, size):
    lower = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", lower)
    if len(words) < size:
        return {tuple(words)} if words else set()
    return {tuple(words[k : k + size]) for k in range(len(words) - size + 1)}


def brute(rows, size, percent):
    sets = {i: shingle_set(t, size) for i, t in rows}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    inverted = defaultdict(list)
    for i in sorted(sets):
        common = Counter(j for s in sets[i] for j in inverted[s])
        for s in sets[i]:
            inverted[s].append(i)
        for j, n in common.items():
            if 100 * n >= percent * (len(sets[i]) + len(sets[j]) - n):
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("salt_rows", [2, 2000])
@pytest.mark.parametrize(("size", "percent"), [(4, 85), (5, 80), (1, 60), (2, 100)])
def test_equals_brute_force(docs, size, percent, salt_rows, monkeypatch):
    monkeypatch.setattr(shingle_join, "SALT_ROWS", salt_rows)
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    found = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.linked(docs, size, percent).collect()}
    assert found == brute(rows, size, percent)


def test_tables_of_the_driver(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in df.collect()]
    found = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.linked(df, 4, 85).collect()}
    assert found == brute(rows, 4, 85)


def test_boilerplate_under_the_threshold_makes_few_candidates(spark, monkeypatch):
    """Texts that share most of their words, but too few: few of their pairs are compared whole."""
    rng, seen, verified = random.Random(3), [], shingle_join.verified
    common = " ".join(f"w{i}" for i in range(100))
    rows = [(i, common + " " + " ".join(f"u{i}x{rng.randrange(10**9)}" for _ in range(25 + i % 9))) for i in range(400)]

    def counted(pairs, *rest):
        seen.append(pairs.count())
        return verified(pairs, *rest)

    monkeypatch.setattr(shingle_join, "verified", counted)
    monkeypatch.setattr(shingle_join, "SALT_ROWS", 50)
    found = shingle_join.linked(spark.createDataFrame(rows, "doc_id long, text string"), 4, 85).collect()
    assert all(r["component_id"] == r["doc_id"] for r in found) and sum(seen) < 4 * len(rows)


def test_odd_rows(odd_docs, no_docs):
    rows = shingle_join.linked(odd_docs, 4, 85).collect()
    assert len(rows) == odd_docs.count()
    assert [r["component_id"] for r in rows if r["doc_id"] is None] == [None] * 3
    assert shingle_join.linked(no_docs, 4, 85).collect() == []
    kept = shingle_join.one_of_each(odd_docs, 5, 80)
    assert kept.columns == odd_docs.columns
    texts = Counter(r["text"] for r in kept.collect() if r["doc_id"] is not None and r["text"])
    assert max(texts.values()) == 1


def test_components(spark):
    edges = [(i, i + 1) for i in range(1, 40)] + [(100, 102), (102, 101), (101, 100), (7, 7), (200, 50)]
    found = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert found == {**{i: 1 for i in range(1, 41)}, 100: 100, 101: 100, 102: 100, 200: 50, 50: 50}
    assert components(spark.createDataFrame([], "a long, b long")).collect() == []
