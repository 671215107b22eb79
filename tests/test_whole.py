"""Queries of joins, sets and matches read every row of their tables."""

from collections import Counter

import pytest

from idlink.operators import baselines, link, measure
from idlink.plans import methods, relational
from idlink.sources import catalog

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def orders(spark):
    return spark.read.parquet(f"{SF}/orders.parquet").collect()


@pytest.fixture(scope="module")
def customers(spark):
    return {r["c_custkey"]: r["c_acctbal"] for r in spark.read.parquet(f"{SF}/customer.parquet").collect()}


def rows(spark, name):
    return [tuple(r) for r in relational.QUERIES[name](spark, SF).collect()]


@pytest.mark.parametrize("how", ["left", "right", "full"])
def test_outer_joins_keep_all_rows(spark, orders, customers, how):
    pairs = [(r["o_custkey"], r["o_orderkey"]) for r in orders if r["o_custkey"] in customers and r["o_totalprice"] < 20 * customers[r["o_custkey"]]]
    alone = [(k, None) for k in set(customers) - {k for k, _ in pairs}]
    spare = [(None, o) for o in {r["o_orderkey"] for r in orders} - {o for _, o in pairs}]
    assert pairs and alone and spare
    assert Counter(rows(spark, f"join_{how}")) == Counter(pairs + alone * (how != "right") + spare * (how != "left"))


def test_null_safe_join_pairs_all_orders(spark, orders):
    a, b = (Counter(r["o_orderpriority"] if r["o_orderstatus"] != out else None for r in orders) for out in "PO")
    assert rows(spark, "join_nullsafe") == [(sum(n * b[k] for k, n in a.items()),)]


def test_lateral_join_serves_every_customer(spark, orders):
    assert {k for k, _ in rows(spark, "join_lateral")} == {r["o_custkey"] for r in orders}


def test_sets_take_every_order(spark, orders):
    a, b = (Counter(r["o_custkey"] for r in orders if (r["o_orderstatus"] == "F") == done) for done in (True, False))
    expected = {"union_all": a + b, "union": Counter(set(a) | set(b)), "intersect": Counter(set(a) & set(b)), "intersect_all": a & b, "except": Counter(set(a) - set(b)), "except_all": a - b}
    for name, kept in expected.items():
        assert Counter(k for (k,) in rows(spark, f"set_{name}")) == kept


def test_attr_classes_hold_every_match(spark):
    attrs = catalog.attributes(catalog.pages(spark, SF))
    expected = {(r["page_a"], r["page_b"]) for r in baselines.attr_match(attrs, 4).collect()}
    found = methods.QUERIES["attr_match"](spark, SF).collect()
    assert {r["page_b"] for r in found} == {r["page_id"] for r in attrs.collect()}
    classes = {}
    for r in found:
        classes.setdefault(r["page_a"], []).append((r["page_b"], r["section"]))
    assert expected == {(p, q) for held in classes.values() for p, s in held for q, t in held if p < q and s != t}
    assert len(expected) == sum(n for _, n in {(r["page_a"], r["n_pairs"]) for r in found})


def test_whole_recall_counts_every_product(spark):
    pages = catalog.pages(spark, SF)
    judged = link.pairs(pages.select("page_id", "truth", "section").withColumnRenamed("truth", "ident"))
    (row,) = methods.QUERIES["link_recall"](spark, SF).collect()
    links = link.pairs(methods._linkable(spark, SF))
    assert row["true"] == judged.count() > 0 and row["found"] == judged.join(links, ["page_a", "page_b"], "left_semi").count()


def test_whole_recall_of_pages_with_several_identifiers(spark):
    truth = spark.createDataFrame([(i, i // 5) for i in range(15)], "page_id long, truth long")
    held = [(0, "a"), (0, "b"), (1, "a"), (1, "b"), (2, "b"), (2, "c"), (3, "c"), (5, "a"), (6, "c"), (7, "a"), (10, "x")]
    (row,) = measure.whole_recall(spark.createDataFrame(held, "page_id long, ident string"), truth).collect()
    by = {}
    for p, i in held:
        by.setdefault(p, set()).add(i)
    found = sum(1 for p in by for q in by if p < q and p // 5 == q // 5 and by[p] & by[q])
    assert (row["found"], row["true"]) == (found, 30)
