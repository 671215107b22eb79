import hashlib
import random

import pytest

from idlink.llm import prefix_hashes
from idlink.llm.prefix_hashes import Prefixes


def likeness(a, b):
    longest = max(len(a), len(b))
    if not longest:
        return 1.0
    i = j = 0
    while i < min(len(a), len(b)) and a[i] == b[i]:
        i += 1
    while j < min(len(a), len(b)) and a[-1 - j] == b[-1 - j]:
        j += 1
    return min(longest, i + j) / longest


@pytest.mark.parametrize("ranges", [1, 3, 50])
def test_equals_brute_force(docs, ranges):
    source = sorted(((r["doc_id"], r["text"] or "") for r in docs.collect()), reverse=True)
    found = {r["doc_id"]: r for r in prefix_hashes.fingerprinted(docs, ranges).collect()}
    assert len(found) == len(source)
    by_text = {}
    for k, (i, text) in enumerate(source):
        follower = source[(k + 1) % len(source)][1]
        half = len(text) // 2
        changed = text[: len(text) - half] + follower[:half]
        r = found[i]
        assert (r["n_chars"], r["edited_sha256"]) == (len(text), hashlib.sha256(changed.encode()).hexdigest())
        assert r["near_edited"] == pytest.approx(likeness(text, changed)) and r["near_next"] == pytest.approx(likeness(text, follower))
        assert by_text.setdefault(text, r["fingerprint"]) == r["fingerprint"]
        assert by_text.setdefault(changed, r["edited_fingerprint"]) == r["edited_fingerprint"]
    assert len(set(by_text.values())) == len(by_text)


def test_span_equality_and_extension():
    rng = random.Random(3)
    for _ in range(200):
        a, b = ("".join(rng.choice("abé😀") for _ in range(rng.randint(1, 25))) for _ in range(2))
        x, y = Prefixes(a), Prefixes(b)
        i, j = rng.randrange(len(a) + 1), rng.randrange(len(b) + 1)
        n = rng.randint(0, min(len(a) - i, len(b) - j))
        assert x.same(i, y, j, n) == (a[i : i + n] == b[j : j + n])
        k = 0
        while i + k < len(a) and j + k < len(b) and a[i + k] == b[j + k]:
            k += 1
        assert x.forward(i, y, j) == k


def covered(a, b):
    longest = max(len(a), len(b))
    if not longest:
        return 1.0
    i = j = 0
    while i < min(len(a), len(b)) and a[i] == b[i]:
        i += 1
    while j < min(len(a), len(b)) and a[-1 - j] == b[-1 - j]:
        j += 1
    spans = lambda t: [t[k : k + prefix_hashes.SPAN] for k in range(len(t) - prefix_hashes.SPAN + 1)]
    counts = []
    for own, other in ((a, b), (b, a)):
        held, places = set(spans(other)), {*range(i), *range(len(own) - j, len(own))}
        for k, span in enumerate(spans(own)):
            if span in held:
                places.update(range(k, k + prefix_hashes.SPAN))
        counts.append(len(places))
    return min(counts) / longest


def test_covered_equals_brute_force(docs):
    source = sorted(((r["doc_id"], r["text"] or "") for r in docs.collect()), reverse=True)
    found = {r["doc_id"]: r for r in prefix_hashes.fingerprinted(docs).collect()}
    for k, (i, text) in enumerate(source):
        follower = source[(k + 1) % len(source)][1]
        assert found[i]["covered_next"] == pytest.approx(covered(text, follower))
        assert found[i]["covered_edited"] == pytest.approx(covered(text, prefix_hashes.edited(text, follower)))


def test_edits_near_both_ends_and_shifted_text():
    rng = random.Random(5)
    text = "".join(rng.choice("abcdeé 😀") for _ in range(2000))
    other = text[:3] + "#" + text[4:1000] + "##" + text[1000:1995] + "#" + text[1996:]
    a, b = Prefixes(text), Prefixes(other)
    assert a.likeness(b) < 0.01 and a.covered(b) == pytest.approx(b.covered(a)) and a.covered(b) > 0.99
    moved = Prefixes(text[1200:] + text[:1200])
    assert a.likeness(moved) < 0.1 and a.covered(moved) == 1.0
    assert a.covered(Prefixes(text + text)) == 0.5 and a.covered(Prefixes("z" * 2000)) == 0


@pytest.mark.parametrize("ranges", [1, 4, 40])
def test_repeated_and_null_ids_follow_one_order(spark, ranges):
    """Half of the rows share an id and a fifth have none: every row has one follower, in one circle over all rows."""
    from pyspark.sql import functions as F

    rows = [(7 if i % 2 else None if i % 5 == 0 else i, f"text {i} " + "ab" * (i % 17)) for i in range(200)] + [(7, "twice"), (7, "twice"), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    ties = {r["text"]: r["tie"] for r in docs.select(F.coalesce("text", F.lit("")).alias("text"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("tie")).collect()}
    line = sorted(((i if i is not None else -(1 << 63), ties[t or ""], i, t or "") for i, t in rows), reverse=True, key=lambda r: r[:2])
    expected = []
    for k, (_, _, i, text) in enumerate(line):
        changed = prefix_hashes.edited(text, line[(k + 1) % len(line)][3])
        expected.append((i, len(text), hashlib.sha256(changed.encode()).hexdigest()))
    found = [(r["doc_id"], r["n_chars"], r["edited_sha256"]) for r in prefix_hashes.fingerprinted(docs, ranges).collect()]
    assert sorted(found, key=str) == sorted(expected, key=str)
    spread = prefix_hashes.dealt(docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")), 40).where("guest = 0").groupBy("bucket").count().agg(F.max("count")).first()[0]
    assert spread < 30


def test_odd_rows(spark, odd_docs, no_docs):
    assert prefix_hashes.fingerprinted(odd_docs).count() == odd_docs.count()
    assert prefix_hashes.fingerprinted(no_docs).collect() == []
    (one,) = prefix_hashes.fingerprinted(odd_docs.where("text = 'ab cd'")).collect()
    assert one["near_next"] == 1.0 and one["edited_sha256"] == hashlib.sha256(b"ab ab").hexdigest()
