import random

import pytest

from idlink.llm import url_cascade
from idlink.llm.registry import ALLOW, BLOCK

URLS = [None, "", "no scheme", "://", "http://", "http://net", "http://net/", "HTTP://Example.NET/en/x?y=/z", "http://a.b.example.net/EN/", "http://example.net/en", "ftp://x.org/fr/#a", "http://org/fr/", "http://xorg/fr/", "http://example.com/de/1", "http://example.com?/de/", "http://example.com/de", "a://b://net/", "http://.net/x", "http://net./x", "http://EXAMPLE.com#/de/", "http://é.net/\n/x", "http://a" + ".b" * 3000 + ".net/" + "y" * 5000]


def by_hand(url):
    if url is None or "://" not in url:
        return "", "", None, "allow"
    rest = url.split("://", 1)[1]
    cut = min([rest.find(c) for c in "/?#" if c in rest] or [len(rest)])
    host = "".join(c.lower() if c.isascii() else c for c in rest[:cut])
    path = rest[cut:].split("?")[0].split("#")[0]
    best = None
    for verdict, rules in (("block", BLOCK), ("allow", ALLOW)):
        for rule in rules:
            h, p = rule.split("/", 1)
            if (host == h or host.endswith("." + h)) and path.startswith("/" + p) and (best is None or len(rule) > len(best[0])):
                best = (rule, verdict)
    return host, path, *(best or (None, "allow"))


def test_equals_rules_by_hand(spark):
    rows = [(i, u, "x") for i, u in enumerate(URLS)] + [(None, URLS[7], "x"), (0, URLS[0], "x")]
    pages = spark.createDataFrame(rows, "page_id long, url string, host string")
    found = sorted(map(tuple, url_cascade.judged(pages, BLOCK, ALLOW).collect()), key=str)
    assert found == sorted(((i, *by_hand(u)) for i, u, _ in rows), key=str)
    assert url_cascade.judged(pages.limit(0), BLOCK, ALLOW).collect() == []
    assert {r["verdict"] for r in url_cascade.judged(pages, [], [], "block").collect()} == {"block"}


def test_cascade_is_exact_over_its_universe(spark, monkeypatch):
    monkeypatch.setattr(url_cascade, "BITS", 2)  # many false positives: several levels
    keys = [f"host{i}.example/" for i in range(3000)]
    listed = set(random.Random(1).sample(keys, 400))
    frame = lambda ks: spark.createDataFrame([(k,) for k in ks], "key string")
    cascade = url_cascade.built(frame(keys), frame(sorted(listed)))
    assert len(cascade.levels) > 2
    import numpy as np

    rows = frame(keys).select("key", *url_cascade._hashes(url_cascade.F.col("key"))).collect()
    has = cascade.has(np.array([r[1] for r in rows]), np.array([r[2] for r in rows]))
    assert {r[0] for r, h in zip(rows, has) if h} == listed


def test_shards_and_levels(spark, monkeypatch):
    """Few bits to a level: many shards, the same verdicts; and no unfinished cascade is handed out."""
    rows = [(i, u) for i, u in enumerate(URLS)] * 2 + [(i, f"http://h{i}.example.{'net' if i % 2 else 'com'}/{('en', 'de', 'fr')[i % 3]}/{i}") for i in range(100, 900)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    monkeypatch.setattr(url_cascade, "MOST_BITS", 7)
    calls, shards_of = [], url_cascade.shards_of
    monkeypatch.setattr(url_cascade, "shards_of", lambda *a: calls.append(shards_of(*a)) or calls[-1])
    found = sorted(map(tuple, url_cascade.judged(pages, BLOCK, ALLOW).collect()), key=str)
    assert max(calls) > 3 and found == sorted(((i, *by_hand(u)) for i, u in rows), key=str)
    monkeypatch.setattr(url_cascade, "BITS", 1)
    frame = lambda ks: spark.createDataFrame([(k,) for k in ks], "key string")
    keys = [f"k{i}" for i in range(400)]
    with pytest.raises(RuntimeError):
        url_cascade.built(frame(keys), frame(keys[::2]), most_levels=2)


def test_rules_need_a_host(spark):
    with pytest.raises(ValueError):
        url_cascade.judged(spark.createDataFrame([(1, "http://a/")], "page_id long, url string"), ["/path"], [])
