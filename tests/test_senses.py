"""Senses of identifiers by numbered pairs and by joins within a task, against the definition."""

import random

import pytest

from idlink.operators import resolve


def by_definition(rows, support=2):
    held = {}
    for s, i in rows:
        held.setdefault(i, set()).add(s)
    out = {}
    for i, own in held.items():
        parts = [{s} for s in own]
        for j, other in held.items():
            if j != i and len(own & other) >= support:
                met = [p for p in parts if p & other]
                parts = [p for p in parts if not p & other] + [set().union(*met)]
        out.update({(i, s): min(p) for p in parts for s in p})
    return out


@pytest.fixture(scope="module")
def rows():
    lot = random.Random(5)
    return sorted({(f"s{lot.randrange(30)}", f"i{lot.randrange(25)}") for _ in range(170)})


@pytest.mark.parametrize("most", [0, 1 << 20])
def test_senses(spark, monkeypatch, rows, most):
    monkeypatch.setattr(resolve, "LOCAL", most)
    if most:
        monkeypatch.setattr(resolve, "connected", None)
    baskets = spark.createDataFrame(rows, "section string, ident string").repartition(3)
    expected = by_definition(rows)
    assert len(set(expected.values())) > 3
    for got in (resolve.senses(baskets), resolve.senses(baskets, resolve.companions(baskets))):
        assert {(r.ident, r.section): r.sense for r in got.collect()} == expected and got.count() == len(expected)


def test_senses_of_nulls_and_nothing(spark):
    baskets = spark.createDataFrame([("s1", None), (None, "x"), ("s1", "x")], "section string, ident string")
    assert sorted(map(tuple, resolve.senses(baskets).collect()), key=str) == [("x", "s1", "s1"), ("x", None, None), (None, "s1", "s1")]
    assert resolve.senses(baskets.limit(0)).count() == 0
