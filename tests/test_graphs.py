"""Several trust graphs at once give what each gives alone, and write a row an edge and not one for each graph."""

import os
import random

import pytest
from pyspark.sql import functions as F

from idlink.operators import measure, seeds, trust
from idlink.plans import methods, state

SF, N = "/root/testdata/sf0.001", 3


@pytest.fixture(scope="module")
def parts(spark):
    """Regions of random tokens, one of which is chosen; each rule is in some graphs."""
    lot = random.Random(3)
    rules = {(f"s{s}", f"s{s}#r{r}"): lot.randrange(1 << N) for s in range(6) for r in range(3)}
    texts = [(s, r, p, lot.sample("abcdefghij", 3)) for s, r in rules for p in range(4)]
    tokens = spark.createDataFrame([(s, r, p, t) for s, r, p, own in texts for t in own], "section string, rule_id string, page_id long, token string")
    candidates = spark.createDataFrame([(s, r, p, min(own), 1) for s, r, p, own in texts], "section string, rule_id string, page_id long, ident string, pages long")
    graphs = spark.createDataFrame([(s, r, g) for (s, r), g in rules.items() if g], "section string, rule_id string, graphs int")
    return tokens, candidates, graphs


def test_graphs_at_once_equal_each_alone(spark, parts):
    tokens, candidates, graphs = parts
    numbers = trust.numbered_rules(graphs)
    asked = candidates.join(graphs, ["section", "rule_id"])
    idents = trust.numbered_idents(asked)
    edges = trust.graph_edges(candidates, tokens, numbers, idents, N)
    by_ident, by_rule = trust.reinforce_graphs(edges, N)
    relative = trust.relative_bits(by_rule, numbers, N)
    named = edges.join(idents.select("node", "ident"), "node").join(numbers.select("rule", "rule_id", "section"), "rule")
    for g in range(N):
        inside = lambda df, bit=1 << g: df.where(F.col("graphs").bitwiseAND(bit) != 0)
        own = inside(graphs).select("rule_id")
        plain = trust.edges(candidates.join(own, "rule_id"), tokens.join(own, "rule_id"))
        got = inside(named).select("ident", "rule_id", "section", F.col("lost").bitwiseAND(1 << g).cast("boolean").cast("int").alias("lost"), "reused")
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, plain.drop("w").collect())) and plain.count() > 10
        x, y, _ = trust.reinforce(plain, eps=0.0, max_rounds=5)
        for wanted, beliefs, names in ((x, by_ident, idents.select(F.col("node").alias("key"), F.col("ident").alias("name"))), (y, by_rule, numbers.select(F.col("rule").alias("key"), F.col("rule_id").alias("name")))):
            found = {r["name"]: r[f"b{g}"] for r in beliefs.join(names, "key").where(f"b{g} is not null").collect()}
            assert found == pytest.approx({r["key"]: r["belief"] for r in wanted.collect()})
        kept = relative.where(F.col("kept").bitwiseAND(1 << g) != 0).join(numbers, "rule").select("rule_id")
        assert {r[0] for r in kept.collect()} == {r["key"] for r in trust.keep_relative(y, plain).collect()}


def test_sets_are_graded_as_each_alone(spark):
    found = spark.createDataFrame([(1, "a", 1), (1, "a", 2), (1, "b", 1), (2, "c", 0), (3, "d", 3)], "page_id long, ident string, sets int")
    gold = spark.createDataFrame([(1, "a"), (2, "c"), (4, "e"), (4, "e")], "page_id long, ident string")
    rows = found.select("page_id", "ident", F.explode(F.expr("filter(array(0, 1, 2), i -> (shiftright(sets, i) & 1) = 1)")).alias("way"))
    plain, got = measure.graded(rows, gold, ["way"]), measure.graded_sets(found, gold, [{"way": i} for i in range(3)])
    assert got.columns == plain.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, plain.collect()))


def test_filter_quality_writes_no_row_for_each_graph(spark, monkeypatch):
    sizes = []
    monkeypatch.setattr(methods, "stored", lambda df: sizes.append((out := state.stored(df)).count()) or out)
    monkeypatch.setattr(trust, "stored", lambda df: sizes.append((out := state.stored(df)).count()) or out)
    rows = methods.QUERIES["filter_quality"](spark, SF).collect()
    chosen = methods._candidates(spark, SF).count()
    assert len(rows) == 4 * len(methods.NOISES) and sizes and max(sizes) < 2 * chosen


def test_spoilt_keywords_move_no_row_within_sections(spark):
    rows = spark.range(40).select(F.concat(F.lit("s"), F.col("id") % 3).alias("section"), F.concat(F.lit("t"), F.col("id")).alias("token")).repartition("section")
    keywords = rows.where("token like '%1'").select("section", F.col("token").alias("ident"))
    before = spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition")
    with state._together(spark):
        plan = seeds.spoilt(keywords, rows, (0.0, 1.0))._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(section" in plan and not any("ident" in x or "token" in x for x in plan.split("hashpartitioning(")[1:] for x in [x.split(")")[0]])
    assert spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition") == before


def test_forgotten_tables_are_gone(spark):
    out = state.stored(spark.range(3))
    assert os.path.exists(out.stored_at.removeprefix("file:"))
    state.forget(out)
    assert not os.path.exists(out.stored_at.removeprefix("file:"))
