"""Measures of quality and cost."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def _f(p: Column, r: Column) -> Column:
    return F.try_divide(2 * p * r, p + r)


def value_prf(got: DataFrame, gold: DataFrame, by: list[str]) -> DataFrame:
    """precision, recall and f of the values got against the golden ones, per group; null where undefined."""
    both = got.select(*by, "value").distinct().withColumn("g", F.lit(1)).join(gold.select(*by, "value").distinct().withColumn("t", F.lit(1)), [*by, "value"], "full")
    common = F.sum(F.when((F.col("g") == 1) & (F.col("t") == 1), 1).otherwise(0))
    sums = both.groupBy(*by).agg(common.alias("common"), F.count("g").alias("got"), F.count("t").alias("gold"))
    sums = sums.withColumns({"precision": F.try_divide(F.col("common").cast("double"), F.col("got")), "recall": F.try_divide(F.col("common").cast("double"), F.col("gold"))})
    return sums.withColumn("f", _f(F.col("precision"), F.col("recall")))


def macro(prf: DataFrame, by: str) -> DataFrame:
    """Means over groups at each value of the knob; an undefined precision is left out."""
    return prf.groupBy(by).agg(F.round(F.avg("precision"), 6).alias("precision"), F.round(F.avg("recall"), 6).alias("recall"), F.count("*").alias("groups"))


def ident_prf(candidates: DataFrame, gold: DataFrame) -> DataFrame:
    """Of (page_id, ident) pairs."""
    found, true = candidates.select("page_id", "ident").distinct(), gold.select("page_id", "ident").distinct()
    right = found.join(true, ["page_id", "ident"], "left_semi").agg(F.count("*").alias("right"))
    return right.crossJoin(found.agg(F.count("*").alias("found"))).crossJoin(true.agg(F.count("*").alias("true"))).select("right", "found", "true", F.round(F.try_divide(F.col("right").cast("double"), F.col("found")), 6).alias("precision"), F.round(F.try_divide(F.col("right").cast("double"), F.col("true")), 6).alias("recall"))


def rule_counts(rules: DataFrame) -> DataFrame:
    """Rules of each section."""
    return rules.groupBy("section").agg(F.count("*").alias("n_rules"))


def validation_audit(tested: DataFrame, max_null: float = 0.5, min_distinct: float = 0.9) -> DataFrame:
    """Rules kept and removed, by reason."""
    reason = F.when(F.col("null_share") > max_null, "null").when(F.col("distinct_share") >= min_distinct, "kept").otherwise("duplicate")
    return tested.select(reason.alias("reason")).groupBy("reason").agg(F.count("*").alias("n_rules"))


def spread(df: DataFrame, per: str) -> DataFrame:
    """How many pages (or sections) have how many rules, and the median."""
    n = df.groupBy(per).agg(F.count_distinct("rule_id").alias("n_rules"))
    middle = n.agg(F.percentile("n_rules", F.lit(0.5)).alias("median"))
    return n.groupBy("n_rules").agg(F.count("*").alias(f"n_{per}s")).crossJoin(middle)


def survivors(before: DataFrame, after: DataFrame) -> DataFrame:
    """Rules, identifiers and pages with three regions at most, before and after a filter."""

    def of(df: DataFrame, name: str) -> DataFrame:
        few = df.groupBy("page_id").agg(F.count_distinct("rule_id").alias("n")).agg(F.sum((F.col("n") <= 3).cast("long")).alias("few"))
        return df.agg(F.count_distinct("rule_id").alias("rules"), F.count_distinct("ident").alias("idents")).crossJoin(few).select(F.lit(name).alias("stage"), "rules", "idents", F.coalesce("few", F.lit(0)).alias("pages_up_to_3"))

    return of(before, "before").unionByName(of(after, "after"))


def discovery_curve(found: DataFrame, key: str) -> DataFrame:
    """Distinct keys first found by each round, and so far."""
    first = found.groupBy(key).agg(F.min("round").alias("round")).groupBy("round").agg(F.count("*").alias("fresh"))
    return first.withColumn("total", F.sum("fresh").over(W.orderBy("round").rowsBetween(W.unboundedPreceding, W.currentRow)))


def rounds_to(curve: DataFrame, share: float = 0.99) -> DataFrame:
    """The first round with a share of all that is found in the end."""
    last = F.max("total").over(W.partitionBy())
    return curve.withColumn("last", last).where(F.col("total") >= share * F.col("last")).agg(F.min("round").alias("round"))


def page_cost(spark, history: list[dict]) -> DataFrame:
    """Pages processed by each round, and so far."""
    rows = spark.createDataFrame([(h["round"], h["policy"], int(h["sections_new"]), int(h["pages_cost"])) for h in history], "round int, policy string, sections_new long, pages_cost long")
    return rows.withColumn("pages_total", F.sum("pages_cost").over(W.partitionBy("policy").orderBy("round").rowsBetween(W.unboundedPreceding, W.currentRow)))


def section_coverage(candidates: DataFrame, sections: DataFrame) -> DataFrame:
    """Sections with an identifier, of all."""
    return candidates.agg(F.count_distinct("section").alias("covered")).crossJoin(sections.agg(F.count("*").alias("sections"))).withColumn("share", F.round(F.col("covered") / F.col("sections"), 6))


def ident_recall(candidates: DataFrame, heldout: DataFrame) -> DataFrame:
    """Held-out identifiers that were found."""
    found = heldout.join(candidates.select("ident").distinct(), "ident", "left_semi").agg(F.count("*").alias("found"))
    return found.crossJoin(heldout.agg(F.count("*").alias("heldout"))).withColumn("recall", F.round(F.try_divide(F.col("found").cast("double"), F.col("heldout")), 6))


def ident_density(candidates: DataFrame) -> DataFrame:
    """Distinct identifiers, occurrences, pages and identifiers a page."""
    rows = candidates.select("page_id", "ident").distinct()
    return rows.agg(F.count_distinct("ident").alias("idents"), F.count("*").alias("occurrences"), F.count_distinct("page_id").alias("pages")).withColumn("per_page", F.round(F.try_divide(F.col("occurrences").cast("double"), F.col("pages")), 6))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """How far two sets of identifiers are the same."""
    both = a.select("ident").distinct().withColumn("a", F.lit(1)).join(b.select("ident").distinct().withColumn("b", F.lit(1)), "ident", "full")
    counts = both.agg(F.count("a").alias("a"), F.count("b").alias("b"), F.sum(F.when(F.col("a").isNotNull() & F.col("b").isNotNull(), 1).otherwise(0)).alias("both"), F.count("*").alias("any"))
    return counts.withColumn("jaccard", F.try_divide(F.col("both").cast("double"), F.col("any")))


def link_mix(candidates: DataFrame, classes: DataFrame) -> DataFrame:
    """Page pairs that share an identifier, by the classes of their sections, counted without building one."""
    rows = candidates.select("ident", "section", "page_id").distinct().join(classes.select("section", "class"), "section")
    n = rows.groupBy("ident").agg(F.sum((F.col("class") == "head").cast("long")).alias("h"), F.sum((F.col("class") == "tail").cast("long")).alias("t"))
    return n.agg(F.sum(F.expr("h * (h - 1) div 2")).alias("head_head"), F.sum(F.expr("t * (t - 1) div 2")).alias("tail_tail"), F.sum(F.expr("h * t")).alias("head_tail"))


def link_curve(found: DataFrame) -> DataFrame:
    """Page pairs linked by each round: those among the pages so far less those before."""
    pages = found.select("ident", "page_id", "round").distinct().groupBy("ident", "round").agg(F.count("*").alias("n"))
    so_far = F.sum("n").over(W.partitionBy("ident").orderBy("round").rowsBetween(W.unboundedPreceding, W.currentRow))
    fresh = pages.withColumn("s", so_far).select("round", F.expr("s * (s - 1) div 2 - (s - n) * (s - n - 1) div 2").alias("pairs"))
    by_round = fresh.groupBy("round").agg(F.sum("pairs").alias("links_new"))
    return by_round.withColumn("links_total", F.sum("links_new").over(W.orderBy("round").rowsBetween(W.unboundedPreceding, W.currentRow)))


def pair_recall(links: DataFrame, judged: DataFrame) -> DataFrame:
    """Judged true pairs that were linked."""
    true = judged.where("same").select("page_a", "page_b")
    return true.join(links, ["page_a", "page_b"], "left_semi").agg(F.count("*").alias("found")).crossJoin(true.agg(F.count("*").alias("true"))).withColumn("recall", F.round(F.try_divide(F.col("found").cast("double"), F.col("true")), 6))


def whole_recall(candidates: DataFrame, truth: DataFrame) -> DataFrame:
    """pair_recall() of the pairs that share an identifier, over all pages of (page_id, truth), from counts.

    Pages are grouped by truth and set of identifiers.  Of two groups of a
    truth, all page pairs are linked or none; a group that shares several
    identifiers with another is one pair of groups.
    """
    pairs = lambda c: F.expr(f"{c} * ({c} - 1) div 2")
    sets = candidates.groupBy("page_id").agg(F.array_sort(F.collect_set("ident")).alias("idents"))
    groups = truth.join(sets, "page_id").groupBy("truth", "idents").agg(F.count("*").alias("n"))
    within = groups.agg(F.coalesce(F.sum(pairs("n")), F.lit(0)).alias("within"))
    held = groups.select("truth", "idents", "n", F.explode("idents").alias("ident"))
    a, b = held.alias("a"), held.alias("b")
    met = a.join(b, (F.col("a.truth") == F.col("b.truth")) & (F.col("a.ident") == F.col("b.ident")) & (F.col("a.idents") < F.col("b.idents")))
    across = met.select(F.col("a.truth").alias("truth"), F.col("a.idents").alias("x"), F.col("b.idents").alias("y"), (F.col("a.n") * F.col("b.n")).alias("n")).distinct().agg(F.coalesce(F.sum("n"), F.lit(0)).alias("across"))
    true = truth.groupBy("truth").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum(pairs("n")), F.lit(0)).alias("true"))
    return within.crossJoin(across).crossJoin(true).select((F.col("within") + F.col("across")).alias("found"), "true").withColumn("recall", F.round(F.try_divide(F.col("found").cast("double"), F.col("true")), 6))


def pairwise(partition: DataFrame, truth: DataFrame) -> DataFrame:
    """Pairwise precision and recall, and purity, of a partition (page_id, cluster_id) against (page_id, truth), from counts."""
    cells = partition.join(truth, "page_id").groupBy("cluster_id", "truth").agg(F.count("*").alias("n"))
    pairs = lambda c: F.sum(F.expr(f"{c} * ({c} - 1) div 2"))
    right = cells.agg(pairs("n").alias("right"))
    got = cells.groupBy("cluster_id").agg(F.sum("n").alias("n"), F.max("n").alias("most"))
    got = got.agg(pairs("n").alias("got"), F.sum("most").alias("pure"), F.sum("n").alias("pages"))
    true = cells.groupBy("truth").agg(F.sum("n").alias("n")).agg(pairs("n").alias("true"))
    return right.crossJoin(got).crossJoin(true).select("right", "got", "true", "pages", F.round(F.try_divide(F.col("right").cast("double"), F.col("got")), 6).alias("precision"), F.round(F.try_divide(F.col("right").cast("double"), F.col("true")), 6).alias("recall"), F.round(F.col("pure") / F.col("pages"), 6).alias("purity"))


def region_tokens(tokens: DataFrame) -> DataFrame:
    """Mean number of tokens in each rule's regions."""
    per_page = tokens.groupBy("rule_id", "page_id").agg(F.count("*").alias("n"))
    return per_page.groupBy("rule_id").agg(F.round(F.avg("n"), 6).alias("mean_tokens"), F.count("*").alias("pages"))


def in_text_share(candidates: DataFrame, tokens: DataFrame, min_tokens: int) -> DataFrame:
    """Chosen identifiers that stand among `min_tokens` tokens or more."""
    size = tokens.groupBy("rule_id", "page_id").agg(F.count("*").alias("n"))
    return candidates.join(size, ["rule_id", "page_id"]).agg(F.sum((F.col("n") >= min_tokens).cast("long")).alias("in_text"), F.count("*").alias("chosen")).withColumn("share", F.round(F.try_divide(F.col("in_text").cast("double"), F.col("chosen")), 6))


def graded(found: DataFrame, gold: DataFrame, by: list[str], sets: list[dict] | None = None) -> DataFrame:
    """ident_prf() for each value of `by`, which columns `found` has; gold (page_id, ident) is the same for all.

    sets: the values of `by`, where `found` has a row's values as bits, for graded_sets().
    """
    if sets is not None:
        return graded_sets(found, gold, sets).select(*by, "right", "found", "true", "precision", "recall")
    found, gold = found.select(*by, "page_id", "ident").distinct(), gold.select("page_id", "ident").distinct()
    marked = found.join(gold.withColumn("good", F.lit(1)), ["page_id", "ident"], "left")
    counts = marked.groupBy(*by).agg(F.count("good").alias("right"), F.count("*").alias("found")).crossJoin(F.broadcast(gold.agg(F.count("*").alias("true"))))
    share = lambda whole: F.round(F.try_divide(F.col("right").cast("double"), F.col(whole)), 6)
    return counts.select(*by, "right", "found", "true", share("found").alias("precision"), share("true").alias("recall"))


def graded_sets(found: DataFrame, gold: DataFrame, sets: list[dict]) -> DataFrame:
    """What graded() gives for several sets at once: found (page_id, ident, sets) has a bit for each set that a row is in, in the order of `sets`, which name the columns."""
    rows = found.select("page_id", "ident", "sets", F.lit(0).alias("good")).unionByName(gold.select("page_id", "ident", F.lit(0).alias("sets"), F.lit(1).alias("good")))
    rows = rows.groupBy("page_id", "ident").agg(F.bit_or("sets").alias("sets"), F.max("good").alias("good"))
    held = lambda i: F.col("sets").bitwiseAND(1 << i) != 0
    each = [F.struct(*(F.lit(v).alias(k) for k, v in x.items()), F.count_if(held(i) & (F.col("good") == 1)).alias("right"), F.count_if(held(i)).alias("found")) for i, x in enumerate(sets)]
    counts = rows.agg(F.array(*each).alias("each"), F.sum("good").alias("true")).select(F.explode("each").alias("x"), "true").select("x.*", "true").where("found > 0")
    share = lambda whole: F.round(F.try_divide(F.col("right").cast("double"), F.col(whole)), 6)
    return counts.select(*sets[0], "right", "found", "true", share("found").alias("precision"), share("true").alias("recall"))


def link_stages(stages: dict[str, DataFrame], truth: DataFrame) -> DataFrame:
    """For each named set of candidates its rules, identifiers, pages and page pairs, and how many pairs are of one truth (page_id, truth).

    A pair that shares several identifiers counts with each.  Pairs are counted
    by identifier and truth, and none is built.
    """
    pairs = lambda n: F.coalesce(F.sum(F.expr(f"{n} * ({n} - 1) div 2")), F.lit(0))
    out = None
    for name, rows in stages.items():
        sums = rows.agg(F.count_distinct("rule_id").alias("rules"), F.count_distinct("ident").alias("idents"), F.count_distinct("page_id").alias("pages"))
        cells = rows.select("ident", "page_id").distinct().join(truth, "page_id").groupBy("ident", "truth").agg(F.count("*").alias("n"))
        right = cells.agg(pairs("n").alias("right"))
        every = cells.groupBy("ident").agg(F.sum("n").alias("n")).agg(pairs("n").alias("pairs"))
        row = sums.crossJoin(every).crossJoin(right).select(F.lit(name).alias("stage"), "*", F.round(F.try_divide(F.col("right").cast("double"), F.col("pairs")), 6).alias("precision"))
        out = row if out is None else out.unionByName(row)
    return out


def link_mix_idents(candidates: DataFrame) -> DataFrame:
    """Identifiers of several sections and their page pairs, by head and tail of the identifiers' pages."""
    from idlink.operators.sections import head_tail

    shared = candidates.groupBy("ident").agg(F.count_distinct("page_id").alias("n_occ"), F.count_distinct("section").alias("sections")).where("sections > 1")
    classes = head_tail(shared.select("ident", "n_occ"), "n_occ", "ident")
    return classes.groupBy("class").agg(F.count("*").alias("idents"), F.sum(F.expr("n_occ * (n_occ - 1) div 2")).alias("pairs"))


def ident_classes(candidates: DataFrame) -> DataFrame:
    """ident and class: `single` of one section, else head or tail by the pages that have it."""
    from idlink.operators.sections import head_tail

    spread = candidates.groupBy("ident").agg(F.count_distinct("page_id").alias("n_occ"), F.count_distinct("section").alias("sections"))
    shared = head_tail(spread.where("sections > 1").select("ident", "n_occ"), "n_occ", "ident").select("ident", "class")
    return shared.unionByName(spread.where("sections = 1").select("ident", F.lit("single").alias("class")))


def class_curves(found: DataFrame, sections: DataFrame) -> DataFrame:
    """round, kind, class, fresh and total: identifiers and sections by the round that first found them, and page pairs.

    found: section, page_id, ident, round; sections: section, class.  Kinds:
    `idents`, `sections`, `links_by_ident` (single, head, tail identifiers) and
    `links_by_section` (head_head, tail_tail, head_tail).
    """
    classes = ident_classes(found)
    first = lambda key, of, kind: found.groupBy(key).agg(F.min("round").alias("round")).join(of, key).groupBy("round", "class").agg(F.count("*").alias("fresh")).withColumn("kind", F.lit(kind))
    pages = found.select("ident", "section", "page_id", "round").distinct().join(sections.select("section", "class"), "section")
    n = pages.groupBy("ident", "round").agg(F.count_if(F.col("class") == "head").alias("h"), F.count_if(F.col("class") == "tail").alias("t"))
    so_far = W.partitionBy("ident").orderBy("round").rowsBetween(W.unboundedPreceding, W.currentRow)
    n = n.withColumns({"H": F.sum("h").over(so_far), "T": F.sum("t").over(so_far)})
    pairs = lambda x: f"({x}) * (({x}) - 1) div 2"
    counted = n.select("ident", "round", F.expr(f"{pairs('H')} - {pairs('H - h')}").alias("head_head"), F.expr(f"{pairs('T')} - {pairs('T - t')}").alias("tail_tail"), F.expr("H * T - (H - h) * (T - t)").alias("head_tail"))
    by_section = counted.unpivot(["ident", "round"], ["head_head", "tail_tail", "head_tail"], "class", "n")
    links = lambda df, kind: df.groupBy("round", "class").agg(F.sum("n").alias("fresh")).withColumn("kind", F.lit(kind))
    by_ident = by_section.groupBy("ident", "round").agg(F.sum("n").alias("n")).join(classes, "ident")
    rows = first("ident", classes, "idents")
    for more in (first("section", sections.select("section", "class"), "sections"), links(by_ident, "links_by_ident"), links(by_section, "links_by_section")):
        rows = rows.unionByName(more)
    total = F.sum("fresh").over(W.partitionBy("kind", "class").orderBy("round").rowsBetween(W.unboundedPreceding, W.currentRow))
    return rows.select("round", "kind", "class", "fresh", total.alias("total"))


def presence(pages: DataFrame, has_ident: Column, noisy: Column) -> DataFrame:
    """Pages that show their identifier, noisy pages, and their shares of all."""
    n = F.col("pages")
    sums = pages.agg(F.count_if(has_ident).alias("with_ident"), F.count_if(noisy).alias("noisy"), F.count("*").alias("pages"))
    return sums.withColumns({"ident_share": F.round(F.try_divide(F.col("with_ident").cast("double"), n), 6), "noisy_share": F.round(F.try_divide(F.col("noisy").cast("double"), n), 6)})
