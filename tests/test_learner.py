"""Sections learnt in one go are learnt as by joins, and exploration writes no long table as rows."""

import pytest
from pyspark.sql import functions as F

from idlink.operators import dom, explore, seeds, tokens, trust
from idlink.sources import catalog

SF = "/root/testdata/sf0.001"
ODD = ["", "no tag", "<p>a</p>", "<p> </p><p>b</p>", "<p>a &amp; b</p>", "<p>a<b>c</b>d", "<title><b>x</b></title>", "<script>if (a<b) c</script><p>d</p>", "<!-- > x <p> --><p>y</p>", "<a t='> z <'>w</a>", "<p>\ue0000\ue001</p>", "<li>1<li>2</ul>", "<p>a< >b</p>", "<p>\u00e9t\u00e9</p>"]


@pytest.fixture(scope="module")
def small(spark):
    return catalog.pages(spark, SF).where("site <= 9")


@pytest.mark.parametrize("attributes", [False, True])
def test_shapes_read_what_is_parsed(attributes):
    shapes = dom.Shapes(attributes)
    for html in [None, *ODD, *(h.replace("a", "q r").replace("b", "\t") for h in ODD), *ODD]:
        trails, texts = shapes.read(html)
        assert list(zip(texts, trails, strict=True)) == dom.parsed(html, attributes)


def test_words_of_pages(spark):
    pages = spark.createDataFrame([("s", i, h) for i, h in enumerate([None, *ODD])], "section string, page_id long, html string")
    own = explore.words_of(pages).select("section", "page_id", F.explode("held").alias("token"))
    assert sorted(map(tuple, own.collect())) == sorted(map(tuple, explore.page_words(pages).collect()))
    words = {r["page_id"]: set(r["held"] or ()) for r in explore.words_of(pages).where("plain").collect()}
    leaves = dom.leaves(pages).select("page_id", F.explode(tokens.split(F.col("text"))).alias("token")).collect()
    assert words and all(r["token"] in words[r["page_id"]] for r in leaves if r["page_id"] in words)


def test_sections_learnt_in_one_go_as_by_joins(spark, small, monkeypatch):
    odd = F.when(F.col("page_id") % 5 == 0, F.lit("<p>one &amp; two</p>")).otherwise(F.lit(""))
    rendered = catalog.rendered(small).withColumn("html", F.concat("html", F.when(F.crc32("section") % 3 == 0, odd).otherwise(F.lit("")))).localCheckpoint()
    keywords = small.where("site % 2 = 0").select(F.col("gid").alias("ident")).distinct()
    made = []
    for most in (explore.MOST_PAGES, 0):
        monkeypatch.setattr(explore, "MOST_PAGES", most)
        learner = explore.Learner(rendered, min_pages=2)
        candidates, places = learner.learn(learner.sizes, keywords, learner.find(keywords, None))
        made.append((learner.fitting.count(), candidates, places))
    sizes = learner.sizes.count()
    assert 0 < made[0][0] < sizes and made[1][0] == 0
    one, other = (sorted(map(tuple, m[1].collect())) for m in made)
    assert one == other != []
    # the graph is that of the whole tables of regions' tokens
    pages = {(r["section"], r["page_id"]): r["html"] for r in rendered.collect()}
    regions = {(r["section"], r["rule_id"]) for r in made[0][2].collect()}
    words = []
    for (section, page_id), html in pages.items():
        at = {}
        for text, trail in dom.parsed(html):
            steps = [f"{x['label']}[{x['nth']}]" for x in trail]
            for label, way in [("^", "/".join(steps)), *((x["label"], "/".join(steps[d + 1 :])) for d, x in enumerate(trail))]:
                at.setdefault(f"{section}#{label}#{way}", []).append(text)
        words += [(section, rule, page_id, texts[0]) for rule, texts in at.items() if len(texts) == 1 and (section, rule) in regions]
    words = tokens.exploded(spark.createDataFrame(words, "section string, rule_id string, page_id long, text string"))
    wanted = trust.edges(made[0][1], words).select("ident", "rule_id", "section", "lost", "reused", "w")
    found = trust.edges_of(made[0][2], trust.discards(made[0][2])).select(*wanted.columns)
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, wanted.collect()))


def test_exploration_writes_no_long_table_as_rows(spark, small, monkeypatch):
    monkeypatch.setattr(explore, "materialised", None)
    start = seeds.from_microdata(catalog.microdata(small), share=0.5).where("role = 'seed'")
    kept, history = explore.run(explore.Learner(catalog.rendered(small), min_pages=3, relative=True), start, explore.EvidenceFirst(k=500, min_hits=1), 10_000, 3)
    assert history[0]["sections_new"] > 0 and kept.count() > 0
