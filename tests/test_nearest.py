"""Nearest vectors by blocks, against the definition."""

import pyspark.sql.functions as F
import pytest

from idlink.operators import nearest
from idlink.plans import relational

SF = "/root/testdata/sf0.001"


def by_definition(rows, k):
    def near(p, q):
        if p is None or q is None or None in p or None in q or len(p) != len(q):
            return nearest.NULL
        size = sum(x * x for x in p) ** 0.5 * sum(x * x for x in q) ** 0.5
        return round(sum(x * y for x, y in zip(p, q, strict=True)) / size * 1e9) if size else nearest.UNDEFINED

    return {
        (i, j)
        for i, p in rows
        if i is not None and i % 20 == 0
        for _, j in sorted((-near(p, q), j) for j, q in rows if j is not None and j != i)[:k]
    }


@pytest.mark.parametrize("sent", [nearest.SENT, 200])
def test_tops(spark, monkeypatch, sent):
    monkeypatch.setattr(nearest, "SENT", sent)
    monkeypatch.setattr(nearest, "ROWS", 7)
    monkeypatch.setattr(nearest, "QUERIES", 2)
    rows = [(i, [float(i % 7 - 3), float(i % 11), float(i * i % 13 - 5)]) for i in range(100)]
    rows += [(i, [1.0, 2.0, 2.0]) for i in range(100, 130)]
    rows += [(140, None), (141, [0.0, 0.0, 0.0]), (142, [1.0, 2.0]), (143, [1.0, None, 2.0]), (160, [0.0, 0.0, 0.0]), (None, [1.0, 2.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    got = nearest.tops(df.where("vec_id % 20 = 0"), df, 3)
    best = F.row_number().over(relational.W.partitionBy("a").orderBy(F.desc("near"), "b"))
    assert {(r.a, r.b) for r in got.withColumn("rn", best).where("rn <= 3").collect()} == by_definition(rows, 3)


def test_no_rows(spark):
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert nearest.tops(none, none, 3).count() == 0
    rows = spark.createDataFrame([(1, [1.0]), (20, [1.0])], "vec_id long, embedding array<float>")
    assert nearest.tops(none, rows, 3).count() == 0
    assert [tuple(r) for r in nearest.tops(rows.where("vec_id = 20"), rows, 3).collect()] == [(20, 1, 10**9)]


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_cosine_multiplies_blocks(spark):
    """No row of the plan is a pair of vectors."""
    assert "NestedLoopJoin" not in plan(relational.QUERIES["cosine_topk"](spark, SF))
