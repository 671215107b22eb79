"""Worked examples, brute force and properties of the linkage methods."""

import math
from collections import Counter, defaultdict
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from idlink.operators import dom, explore, link, measure, resolve, rules, sections, seeds, select, tokens, trust
from idlink.plans import methods
from idlink.sources import catalog

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def cp(spark):
    return catalog.pages(spark, SF).cache()


@pytest.fixture(scope="module")
def graph(spark, cp):
    applied = catalog.applied(cp).cache()
    words = tokens.exploded(rules.of(rules.validate(applied), applied)).cache()
    frequency = tokens.document_frequency(tokens.exploded(applied)).cache()
    candidates = select.choose(words, frequency).cache()
    return applied, words, frequency, candidates


def test_worked_beliefs(spark):
    """Beliefs converge to the expected values by the largest belief, whatever the start."""
    edges = spark.createDataFrame(methods.EXAMPLE, "ident string, rule_id string, w double")
    for alpha in (0.5, 0.1):
        idents, by_rule, rounds = trust.reinforce(edges, alpha, eps=1e-9)
        r = {x["key"]: x["belief"] for x in by_rule.collect()}
        i = {x["key"]: x["belief"] for x in idents.collect()}
        assert [r[f"r{k}"] for k in range(1, 7)] == pytest.approx([1, 0.6925, 1, 0.4380, 0.7513, 0.7513], abs=1e-3)
        assert [i[k] for k in "abcde"] == pytest.approx([1, 0.7560, 0.5811, 0.0747, 0.0473], abs=1e-3)
        assert {x["key"] for x in trust.keep(by_rule).collect()} == {"r1", "r2", "r3", "r5", "r6"}
        assert {x["key"] for x in trust.keep(idents).collect()} == {"a", "b", "c"}
        assert rounds < 60


def test_components_keep_their_own_best(spark):
    rows = [*methods.EXAMPLE, ("z", "q1", 1.0), ("z", "q2", 0.5)]
    edges = spark.createDataFrame([(i, r, w, r[0]) for i, r, w in rows], "ident string, rule_id string, w double, section string")
    whole = {x["key"]: x["belief"] for x in trust.reinforce(edges, eps=1e-9)[1].collect()}
    parts = {x["key"]: x["belief"] for x in trust.reinforce(edges, eps=1e-9, scope="component")[1].collect()}
    assert whole["q1"] < 0.01 and parts["q1"] == pytest.approx(1) and parts["r1"] == pytest.approx(1)


def test_edge_flags_equal_the_literal_definition(graph):
    _, words, _, candidates = graph
    held, chosen = words.collect(), {(c["rule_id"], c["page_id"]): c["ident"] for c in candidates.collect()}
    lost, pages = defaultdict(set), defaultdict(set)
    for w in held:
        pages[w["token"], w["rule_id"]].add(w["page_id"])
        if chosen[w["rule_id"], w["page_id"]] != w["token"]:
            lost[w["token"]].add(w["section"])
    rows = trust.edges(candidates, words).collect()
    assert rows
    for e in rows:
        c1 = any(s != e["section"] for s in lost[e["ident"]])
        c2 = len(pages[e["ident"], e["rule_id"]]) > 1
        assert (e["lost"], e["reused"]) == (c1, c2) and e["w"] == pytest.approx(1 / (1 + c1 + c2))


def test_choice_is_rarest_and_in_its_region(graph):
    applied, words, frequency, candidates = graph
    text = {(r["rule_id"], r["page_id"]): r["text"] for r in applied.collect()}
    pages = {f["token"]: f["pages"] for f in frequency.collect()}
    for c in candidates.collect():
        parts = [t for t in tokens_of(text[c["rule_id"], c["page_id"]])]
        assert c["ident"] == min(parts, key=lambda t: (pages[t], t))
    scored = tokens.rarity(frequency, 555).collect()
    assert all(s["rarity"] == pytest.approx(math.log(555 / s["pages"])) and s["rarity"] >= 0 for s in scored)


def tokens_of(text):
    import regex

    return [t for t in regex.split(r"[^\p{L}\p{N}]+", text) if t]


def test_regions_behave_as_built(graph):
    applied = graph[0]
    kept = Counter(r["rule_id"].split("#")[1] for r in rules.validate(applied).collect())
    every = rules.validate(applied, enabled=False).count()
    assert "banner" not in kept and kept["headline"] > 20 and sum(kept.values()) < every
    strict, ratio, constant = (rules.validate(applied, distinctness=k).count() for k in ("strict", "ratio", "constant"))
    assert strict <= ratio <= constant


def test_basket_pairs_and_reliable(spark):
    rows = [(s, i) for s, ids in methods.BASKETS.items() for i in ids]
    baskets = spark.createDataFrame(rows, "section string, ident string")
    pairs = {(r["ident_a"], r["ident_b"]): r["n_sections"] for r in resolve.companions(baskets, 1).collect()}
    assert pairs[("B", "C")] == 4 and pairs[("A", "C")] == 3 and pairs[("A", "B")] == 2 and len(pairs) == 18
    solid = resolve.companions(baskets, 2)
    assert {r["ident"] for r in resolve.reliable(solid).collect()} == set("ABCmtu")


def test_senses_part_a_clashing_identifier(spark):
    rows = [("s1", "x"), ("s2", "x"), ("s3", "x"), ("s4", "x"), ("s1", "a"), ("s2", "a"), ("s3", "b"), ("s4", "b"), ("s5", "x")]
    baskets = spark.createDataFrame(rows, "section string, ident string")
    senses = {(r["ident"], r["section"]): r["sense"] for r in resolve.senses(baskets, resolve.companions(baskets)).collect()}
    assert senses["x", "s1"] == senses["x", "s2"] == "s1" and senses["x", "s3"] == senses["x", "s4"] == "s3" and senses["x", "s5"] == "s5"


def test_partition_and_counts_equal_union_find(spark, graph):
    candidates = graph[3].where(F.col("rule_id").endswith("#headline"))
    rows = [(r["ident"], r["page_id"]) for r in candidates.collect()]
    parent = {p: p for _, p in rows}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    by = defaultdict(list)
    for i, p in rows:
        by[i].append(p)
    for ps in by.values():
        for p in ps[1:]:
            a, b = sorted((find(ps[0]), find(p)))
            parent[b] = a
    assert {r["page_id"]: r["cluster_id"] for r in link.partition(candidates).collect()} == {p: find(p) for p in parent}
    pairs = {tuple(sorted(x)) for ps in by.values() for x in combinations(sorted(set(ps)), 2)}
    assert link.pairs(candidates).count() == len(pairs)
    assert sum(r["n_pairs"] for r in link.counts(link.groups(candidates)).collect()) == sum(len(set(p)) * (len(set(p)) - 1) // 2 for p in by.values())


def test_head_tail_is_the_mass_median(spark):
    sizes = [50, 30, 20, 10, 10, 5, 5, 5, 5]
    df = spark.createDataFrame([(f"s{i}", n) for i, n in enumerate(sizes)], "section string, n_pages long")
    found = {r["section"]: r["class"] for r in sections.head_tail(df).collect()}
    assert [s for s in sorted(found) if found[s] == "head"] == ["s0", "s1"]
    from idlink.functions.registered import mass_median

    assert df.agg(mass_median("n_pages")).first()[0] == 30


def test_seed_draws_are_fixed_shares(spark, cp):
    split = seeds.from_microdata(catalog.microdata(cp))
    n = Counter(r["role"] for r in split.collect())
    assert 0.02 < n["seed"] / sum(n.values()) < 0.25
    keywords = spark.createDataFrame([("s", f"k{i}") for i in range(10)], "section string, ident string")
    words = spark.createDataFrame([("s", f"w{i}") for i in range(50)], "section string, token string")
    spoilt = seeds.corrupt(keywords, words, 0.5).collect()
    assert len(spoilt) == 15 and sum(not r["right"] for r in spoilt) == 5


HTML = '<div><li><b>see also X{i}</b><p>id <span>K{i}</span><p>used<div class="box"><span>same</span></div><script>var t = "</p>K{i}"</script>'


def test_dom_rules_on_small_pages(spark):
    """A unique ancestor is found, a null-heavy region and a duplicate one are dropped."""
    docs = [(1, "s", HTML.replace("{i}", "1")), (2, "s", HTML.replace("{i}", "2")), (3, "s", HTML.replace("{i}", "3") + "<em>K3</em>"), (4, "s", None), (5, "s", "<p>broken <b>&amp; open")]
    pages = spark.createDataFrame(docs, "page_id long, section string, html string")
    leaves = dom.leaves(pages).cache()
    texts = {(r["page_id"], r["text"]) for r in leaves.collect()}
    assert (1, "K1") in texts and not any("var t" in t for _, t in texts) and (5, "& open") in texts
    words = leaves.select("section", "page_id", "leaf_id", F.explode(tokens.split(F.col("text"))).alias("token"))
    keys = spark.createDataFrame([("K1",), ("K3",), ("same",)], "ident string")
    made = rules.generate(explore.search(words, keys), leaves)
    applied = rules.apply(made, leaves)
    kept = {r["rule_id"] for r in rules.validate(applied, min_pages=3).collect()}
    values = defaultdict(set)
    for r in applied.collect():
        if r["text"]:
            values[r["rule_id"]].add(r["text"])
    assert [values[k] for k in kept] == [{"K1", "K2", "K3"}]
    assert {frozenset(v) for k, v in values.items() if k not in kept} == {frozenset({"same"}), frozenset({"K3"})}
    assert applied.count() == made.count() * leaves.select("page_id").distinct().count()


def test_unclosed_elements():
    found = dom.parsed("<ul><li>a<li>b<ul><li>c</ul></ul><p>d<p>e<br>f")
    assert [(t, "/".join(s["label"] for s in trail)) for t, trail in found] == [("a", "ul/li"), ("b", "ul/li"), ("c", "ul/li/ul/li"), ("d", "p"), ("e", "p"), ("f", "p")]
    assert [trail[-1]["nth"] for _, trail in found] == [1, 2, 1, 1, 2, 2]


def test_policies_and_bounds(spark, cp, graph):
    applied, words, _, candidates = graph
    found = candidates.where(F.col("rule_id").endswith("#headline")).select("section", "page_id", "ident").cache()
    postings = tokens.exploded(applied).select("token", "section", "page_id").cache()
    sizes = sections.sizes(cp).cache()
    start = seeds.from_microdata(catalog.microdata(cp)).where("role = 'seed'")
    early = {}
    for policy in (explore.EvidenceFirst(k=60, min_hits=3), explore.UniformRandom(k=60, seed=3)):
        rows, history = explore.replay(postings, found, sizes, start, policy, 80, 8)
        admitted = rows.select("section", "round").distinct().collect()
        assert len(admitted) == len({r["section"] for r in admitted})
        largest = sizes.agg(F.max("n_pages")).first()[0]
        assert all(h["pages_cost"] <= max(80, largest) for h in history)
        again = explore.replay(postings, found, sizes, start, policy, 80, 8)[1]
        assert again == history
        early[policy.name] = rows.where("round <= 3").select("ident").distinct().count()
        curve = measure.discovery_curve(rows, "section")
        assert measure.rounds_to(curve).first()[0] <= 8
    assert early["evidence_first"] > 0


def test_explore_learns_from_rendered_pages(spark, cp):
    small = cp.where("site <= 6")
    learner = explore.Learner(catalog.rendered(small), min_pages=4, relative=True)
    start = seeds.from_microdata(catalog.microdata(cp), share=0.5).where("role = 'seed'")
    kept, history = explore.run(learner, start, explore.EvidenceFirst(k=500, min_hits=2), 10_000, 3)
    assert history[0]["sections_new"] > 0
    prf = measure.ident_prf(kept, small.select("page_id", F.col("gid").alias("ident"))).first()
    assert prf["precision"] > 0.5


def test_pages_are_parsed_once_when_admitted(spark, cp, monkeypatch):
    """No page is parsed before its section is admitted, and none twice."""
    parsed, leaves = Counter(), dom.leaves

    def counted(pages, *rest):
        parsed.update(r["page_id"] for r in pages.select("page_id").collect())
        return leaves(pages, *rest)

    monkeypatch.setattr(explore.dom, "leaves", counted)
    small = cp.where("site <= 6")
    learner = explore.Learner(catalog.rendered(small), min_pages=4, relative=True)
    assert not parsed
    start = seeds.from_microdata(catalog.microdata(cp), share=0.3).where("role = 'seed'")
    _, history = explore.run(learner, start, explore.EvidenceFirst(k=50, min_hits=2, min_share=0.3), 60, 4)
    assert set(parsed.values()) == {1} and sum(parsed.values()) == sum(h["pages_cost"] for h in history) < small.count()


def test_any_provider_serves_the_search(spark, cp):
    rendered = catalog.rendered(cp.where("site <= 4"))
    asked = []

    def provider(keywords):
        asked.append(keywords.count())
        return explore.search(explore.page_words(rendered), keywords)

    start = seeds.from_microdata(catalog.microdata(cp), share=0.5).where("role = 'seed'")
    policy = explore.EvidenceFirst(k=50, min_hits=2)
    own = explore.run(explore.Learner(rendered, min_pages=4), start, policy, 1000, 2)[1]
    assert explore.run(explore.Learner(rendered, min_pages=4, provider=provider), start, policy, 1000, 2)[1] == own
    assert len(asked) == len(own)


def test_trusted_keeps_believed_rules_and_identifiers(graph):
    _, words, _, candidates = graph
    idents, by_rule, _ = trust.reinforce(trust.edges(candidates, words), eps=0.0, max_rounds=5)
    i, r = ({x["key"] for x in b.collect() if x["belief"] > 0.5} for b in (idents, by_rule))
    found = {(x["rule_id"], x["ident"]) for x in trust.kept(candidates, idents, by_rule).collect()}
    assert found == {(x["rule_id"], x["ident"]) for x in candidates.collect() if x["ident"] in i and x["rule_id"] in r} != set()


def test_rules_by_section_in_pandas(spark):
    hits, leaves = methods._hit_leaves(spark, SF)
    for options in ({}, {"unique_share": 0.95}, {"unique_share": 1.1, "fallback": None}, {"unique_share": 1.1}):
        one, other = (sorted(map(tuple, f(hits, leaves, **options).collect())) for f in (rules.generate, rules.generate_grouped))
        assert one == other and bool(one) == (options.get("fallback", "root") is not None)


def test_companions_of_large_sections(spark):
    rows = [(f"s{s}", f"i{i:02}") for s in range(3) for i in range(40) if (i + s) % 3]
    baskets = spark.createDataFrame(rows, "section string, ident string")
    one, parted = (sorted(map(tuple, resolve.companions(baskets, 2, part).collect())) for part in (1000, 4))
    by = defaultdict(set)
    for s, i in rows:
        by[s].add(i)
    counts = Counter(p for held in by.values() for p in combinations(sorted(held), 2))
    assert one == parted == sorted((a, b, n) for (a, b), n in counts.items() if n >= 2)


def test_page_gives_first_of_repeated_pivots(spark):
    pages = spark.createDataFrame([(i, "s", f"<ul><li><b>K{i}</b></li></ul>" * (1 + i % 2)) for i in range(6)], "page_id long, section string, html string")
    leaves = dom.leaves(pages)
    rule = spark.createDataFrame([("s", "li", "b[1]", "s#li#b[1]")], "section string, pivot string, path_key string, rule_id string")
    null, first = ({r["page_id"]: r["text"] for r in rules.apply(rule, leaves, m).collect()} for m in ("null", "first"))
    assert null == {i: None if i % 2 else f"K{i}" for i in range(6)} and first == {i: f"K{i}" for i in range(6)}


def test_class_curves_by_hand(spark):
    found = spark.createDataFrame([("s", 1, "a", 1), ("t", 2, "a", 2), ("t", 3, "a", 2), ("s", 1, "b", 1), ("t", 2, "c", 2), ("s", 4, "c", 3)], "section string, page_id long, ident string, round int")
    classes = spark.createDataFrame([("s", "head"), ("t", "tail")], "section string, class string")
    rows = {(r["kind"], r["class"], r["round"]): (r["fresh"], r["total"]) for r in measure.class_curves(found, classes).collect()}
    assert rows["idents", "head", 1] == (1, 1) and rows["idents", "single", 1] == (1, 1) and rows["idents", "tail", 2] == (1, 1)
    assert rows["sections", "head", 1] == rows["sections", "tail", 2] == (1, 1)
    assert rows["links_by_ident", "head", 2] == (3, 3) and rows["links_by_ident", "tail", 3] == (1, 1)
    assert rows["links_by_section", "tail_tail", 2] == (1, 1) and rows["links_by_section", "head_tail", 2] == (2, 2) and rows["links_by_section", "head_tail", 3] == (1, 3)


def test_measures_by_hand(spark):
    got = spark.createDataFrame([("s", "a"), ("s", "b"), ("t", "x")], "section string, value string")
    gold = spark.createDataFrame([("s", "a"), ("s", "c"), ("u", "y")], "section string, value string")
    rows = {r["section"]: r for r in measure.value_prf(got, gold, ["section"]).collect()}
    assert (rows["s"]["precision"], rows["s"]["recall"], rows["s"]["f"]) == (0.5, 0.5, 0.5)
    assert rows["t"]["recall"] is None and rows["u"]["precision"] is None
    part = spark.createDataFrame([(1, "c1"), (2, "c1"), (3, "c1"), (4, "c2")], "page_id long, cluster_id string")
    truth = spark.createDataFrame([(1, 1), (2, 1), (3, 2), (4, 2)], "page_id long, truth long")
    q = measure.pairwise(part, truth).first()
    assert (q["right"], q["got"], q["true"], q["purity"]) == (1, 3, 2, 0.75)
    one = spark.createDataFrame([("a",), ("b",)], "ident string")
    assert measure.agreement(one, one.limit(1)).first()["jaccard"] == 0.5
