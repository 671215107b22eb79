"""What plans must not do on large tables."""

import pytest

from idlink.plans import methods, relational
from idlink.sources import tables

SF = "/root/testdata/sf0.001"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_salted_parts_are_not_sent_whole(spark):
    assert "BroadcastHashJoin" not in plan(relational.QUERIES["join_salted"](spark, SF))


@pytest.mark.parametrize(("module", "name", "of"), [(methods, "basket_pairs", "events"), (relational, "recursive_seq", "lineitem"), (methods, "worked_beliefs", "events")])
def test_reads_its_table(spark, monkeypatch, module, name, of):
    read = []
    monkeypatch.setattr(module, "table", lambda s, d, n, *cols: read.append(n) or tables.table(s, d, n, *cols))
    assert module.QUERIES[name](spark, SF).count() > 0
    assert read == [of]


def test_senses_stop_at_what_the_belief_filter_keeps(spark, monkeypatch):
    monkeypatch.setattr(methods.resolve, "reliable", None)
    assert methods.QUERIES["senses"](spark, SF).count() > 0
