"""The choice of identifiers that moves few rows equals the plain one."""

import random
import re

import pytest
from pyspark.sql import functions as F

from idlink.operators import rules, select, tokens
from idlink.plans import methods

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("common", [0, 3, 512])
def test_equals_the_plain_choice(spark, common):
    """Regions of none, one and several rare tokens, of common ones alone, empty and null."""
    draw = random.Random(common)
    some = lambda: draw.choice([None, "", "--", *(" ".join(draw.choices(["a", "b", "c", *map(str, range(40))], k=draw.randint(1, 4))) for _ in range(9))])
    pages = [(f"s{i % 3}", i, [(r, f"{r}{i} a" if r == "z" else some()) for r in "xyz"]) for i in range(60)]
    nested = spark.createDataFrame(pages, "section string, page_id long, texts array<struct<region:string,text:string>>")
    rows = [(s, f"{s}#{r}", r, i, t) for s, i, texts in pages for r, t in texts]
    applied = spark.createDataFrame(rows, "section string, rule_id string, region string, page_id long, text string")
    frequency = tokens.document_frequency(tokens.exploded(applied))
    assert sorted(map(tuple, tokens.page_frequency(nested).collect())) == sorted(map(tuple, frequency.select("token", "pages").collect()))
    plain = select.choose(tokens.exploded(rules.of(rules.validate(applied, min_distinct=0.9), applied)), frequency)
    got = select.choose_nested(select.validated(nested.repartition("section")), frequency, common)
    assert got.columns == plain.columns and plain.count() > 60
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, plain.collect()))


def test_full_choice_moves_no_row_of_a_region(spark):
    """Neither texts nor tokens of regions are shuffled by rule."""
    plan = methods.QUERIES["choose_ident_full"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    moved = re.findall(r"Exchange hashpartitioning\(([^)]*)", plan)
    assert moved and not any("rule_id" in m for m in moved)


def test_split_takes_letters_and_digits(spark):
    rows = spark.createDataFrame([("a-b  \U00010400x\u00e9 9_z",), ("",), ("..",), (None,)], "t string").select(tokens.split(F.col("t")).alias("t"))
    assert [r["t"] for r in rows.collect()] == [["a", "b", "\U00010400x\u00e9", "9", "z"], [], [], None]
