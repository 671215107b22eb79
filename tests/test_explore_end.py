"""Exploration goes on to its end, or says that it did not."""

import pytest

from idlink.operators import explore
from idlink.plans import methods

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def chain(spark):
    """Eight sections of one page; each names the identifier that leads to the next."""
    names = [(f"s{i}", i, name) for i in range(8) for name in (f"i{i}", f"i{i + 1}")]
    rows = spark.createDataFrame(names, "section string, page_id long, ident string")
    return rows.withColumnRenamed("ident", "token"), rows, rows.groupBy("section").agg({"page_id": "count"}).toDF("section", "n_pages").selectExpr("section", "1L as n_pages"), spark.createDataFrame([("i0",)], "ident string")


@pytest.mark.parametrize("policy", [explore.EvidenceFirst(k=10, min_hits=1), explore.UniformRandom(k=10)])
def test_replay_ends_or_raises(chain, policy):
    found, history = explore.replay(*chain, policy, 1, 30, whole=True)
    assert found.select("section").distinct().count() == 8 and (history[-1]["sections_new"], history[-1]["keywords_next"]) == (0, 0)
    with pytest.raises(explore.Unfinished):
        explore.replay(*chain, policy, 1, 4, whole=True)


def test_history_grows_with_the_pages(spark, monkeypatch):
    """The query hands over shares of the pages and asks for the whole history."""
    asked = {}

    def run(learner, seeds, policy, budget, max_rounds, whole):
        asked.update(k=policy.k, pages=learner.sizes.agg({"n_pages": "sum"}).first()[0], whole=whole)
        return None, [{"round": 1, "policy": "p", "sections_new": 0, "pages_cost": 0, "idents_new": 0}]

    monkeypatch.setattr(explore, "run", run)
    methods.QUERIES["explore_history"](spark, SF)
    assert asked["k"] == asked["pages"] // 5 and asked["whole"]


def test_history_as_a_whole(spark):
    """Rounds follow each other up to one that admits nothing; no section is admitted twice."""
    rows = methods.QUERIES["explore_history"](spark, SF).orderBy("round").collect()
    sizes = methods._learner(spark, SF, relative=False).sizes.selectExpr("count(section)", "sum(n_pages)").first()
    assert [r["round"] for r in rows] == list(range(1, len(rows) + 1)) and rows[-1]["sections_new"] == 0
    assert all(r["sections_new"] > 0 for r in rows[:-1]) and 0 < sum(r["sections_new"] for r in rows) <= sizes[0]
    spent = [sum(r["pages_cost"] for r in rows[: n + 1]) for n in range(len(rows))]
    assert [r["pages_total"] for r in rows] == spent and spent[-1] <= sizes[1]


def test_bounds_as_a_whole(spark):
    """A row for each bound and policy; six rounds at the least bound admit six sections at most."""
    rows = methods.QUERIES["policy_budget_sweep"](spark, SF).collect()
    assert {(r["policy"], r["bound"]) for r in rows} == {(p, b) for p in ("evidence_first", "uniform_random") for b in methods.BOUNDS} and len(rows) == 2 * len(methods.BOUNDS)
    assert all(0 < r["sections"] <= 6 for r in rows if r["bound"] == min(methods.BOUNDS)) and all(r["idents"] > 0 for r in rows)
