"""Extraction rules: where on a section's pages identifiers stand."""

from __future__ import annotations

import re
from collections import Counter

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from idlink.operators import dom

MAX_NULL, MIN_DISTINCT, MIN_PAGES = 0.5, 0.9, 5


def generate(hits: DataFrame, leaves: DataFrame, unique_share: float = 0.30, fallback: str | None = "root") -> DataFrame:
    """A rule for each leaf hit by a keyword: from the deepest ancestor whose label stands once in enough pages, down to the leaf.

    hits: section, page_id, leaf_id; leaves: section, page_id, leaf_id, text,
    trail (array of label and nth, from the root).  A label is unique on a page
    if one node of the page bears it.  Where no ancestor is unique in
    `unique_share` of the section's pages the rule starts at the root, or, with
    fallback None, is left out.  Returns section, pivot, path_key, rule_id.
    """
    steps = leaves.select("section", "page_id", "leaf_id", F.posexplode("trail").alias("depth", "step"))
    nodes = steps.groupBy("section", "page_id", F.col("step.label").alias("label")).agg(F.count_distinct("step.node").alias("n"))
    pages = leaves.groupBy("section").agg(F.count_distinct("page_id").alias("n_pages"))
    unique = nodes.where("n = 1").groupBy("section", "label").agg(F.count("*").alias("once")).join(pages, "section").where(F.col("once") >= unique_share * F.col("n_pages")).select("section", "label")
    hit_steps = steps.join(hits.select("section", "page_id", "leaf_id").distinct(), ["section", "page_id", "leaf_id"], "left_semi")
    marked = hit_steps.withColumn("label", F.col("step.label")).join(unique.withColumn("unique", F.lit(True)), ["section", "label"], "left")
    below = marked.groupBy("section", "page_id", "leaf_id").agg(F.max(F.when(F.col("unique"), F.col("depth"))).alias("pivot_depth"), F.array_sort(F.collect_list(F.struct("depth", F.col("step.label").alias("label"), F.col("step.nth").alias("nth")))).alias("trail"))
    if fallback is None:
        below = below.where(F.col("pivot_depth").isNotNull())
    depth = F.coalesce("pivot_depth", F.lit(0))
    label = F.when(F.col("pivot_depth").isNull(), F.lit("^")).otherwise(F.element_at("trail", depth + 1)["label"])
    start = F.when(F.col("pivot_depth").isNull(), F.lit(0)).otherwise(depth + 1)
    rest = F.filter("trail", lambda x: x["depth"] >= start)
    key = F.concat_ws("/", F.transform(rest, lambda x: F.concat(x["label"], F.lit("["), x["nth"].cast("string"), F.lit("]"))))
    return below.select("section", label.alias("pivot"), key.alias("path_key")).distinct().withColumn("rule_id", F.concat_ws("#", "section", "pivot", "path_key"))


def generate_grouped(hits: DataFrame, leaves: DataFrame, unique_share: float = 0.30, fallback: str | None = "root") -> DataFrame:
    """What generate() gives, a section at a time in pandas: for sections that each fit in a worker, as most do."""
    marked = leaves.join(hits.select("section", "page_id", "leaf_id").distinct().withColumn("hit", F.lit(True)), ["section", "page_id", "leaf_id"], "left")
    nodes = F.transform("trail", lambda x: x["node"])
    rows = marked.select("section", "page_id", F.coalesce("hit", F.lit(False)).alias("hit"), F.transform("trail", lambda x: x["label"]).alias("labels"), F.transform("trail", lambda x: x["nth"]).alias("nths"), nodes.alias("nodes"))

    def infer(pages):
        bearers: dict[tuple, set] = {}
        for page, labels, own in zip(pages["page_id"], pages["labels"], pages["nodes"], strict=True):
            for label, node in zip(labels, own, strict=True):
                bearers.setdefault((label, page), set()).add(node)
        once = Counter(label for (label, _), own in bearers.items() if len(own) == 1)
        least, found = unique_share * pages["page_id"].nunique(), set()
        chosen = pages[pages["hit"]]
        for labels, nths in zip(chosen["labels"], chosen["nths"], strict=True):
            depth = max((d for d, label in enumerate(labels) if once[label] and once[label] >= least), default=None)
            if depth is None and fallback is None:
                continue
            start = 0 if depth is None else depth + 1
            way = "/".join(f"{label}[{nth}]" for label, nth in zip(labels[start:], nths[start:], strict=True))
            found.add(("^" if depth is None else labels[depth], way))
        section = pages["section"].iloc[0]
        return pd.DataFrame([(section, p, w, f"{section}#{p}#{w}") for p, w in sorted(found)], columns=["section", "pivot", "path_key", "rule_id"])

    return rows.groupBy("section").applyInPandas(infer, "section string, pivot string, path_key string, rule_id string")


def placed(leaves: DataFrame, pivots: DataFrame | None = None) -> DataFrame:
    """Each leaf under each of its ancestors, with the way down: section, page_id, leaf_id, text, pivot, node, path_key.

    pivots (section, pivot): leaves of other sections, and ancestors of other
    labels, go before any way is spelt.
    """
    if pivots is not None:
        leaves = leaves.join(pivots.select("section").distinct(), "section", "left_semi")
    way = lambda from_: F.concat_ws("/", F.transform(F.slice("trail", from_, F.greatest(F.size("trail"), F.lit(1))), lambda x: F.concat(x["label"], F.lit("["), x["nth"].cast("string"), F.lit("]"))))
    rooted = leaves.select("section", "page_id", "leaf_id", "text", F.lit("^").alias("pivot"), F.lit(0).cast("long").alias("node"), way(F.lit(1)).alias("path_key"))
    under = leaves.select("*", F.posexplode("trail").alias("depth", "step")).withColumns({"pivot": F.col("step.label"), "node": F.col("step.node")})
    if pivots is not None:
        under = under.join(pivots, ["section", "pivot"], "left_semi")
        rooted = rooted.join(pivots, ["section", "pivot"], "left_semi")
    return rooted.unionByName(under.select("section", "page_id", "leaf_id", "text", "pivot", "node", way(F.col("depth") + 2).alias("path_key")))


def apply(rules: DataFrame, leaves: DataFrame, multi: str = "null") -> DataFrame:
    """Every rule on every page of its section: section, rule_id, page_id, text.

    Null where the page has nothing there.  Where the pivot's label stands
    several times on a page the text is null too, or, with multi `first`, the
    first leaf's.
    """
    every = rules.join(leaves.select("section", "page_id").distinct(), "section")
    wanted = placed(leaves, rules.select("section", "pivot").distinct()).join(rules.select("section", "pivot", "path_key", "rule_id"), ["section", "pivot", "path_key"])
    found = wanted.groupBy("section", "rule_id", "page_id").agg(F.min_by("text", "leaf_id").alias("text"), F.count("*").alias("n"))
    if multi == "null":
        found = found.withColumn("text", F.when(F.col("n") == 1, F.col("text")))
    return every.select("section", "rule_id", "page_id").join(found.drop("n"), ["section", "rule_id", "page_id"], "left")


def tested(applied: DataFrame) -> DataFrame:
    """section, rule_id, pages, share of nulls and share of different values of each rule."""
    values = F.count("text")
    return applied.groupBy("section", "rule_id").agg(F.count("*").alias("pages"), (1 - values / F.count("*")).alias("null_share"), F.try_divide(F.count_distinct("text"), values).alias("distinct_share"), F.count_distinct("text").alias("values"))


def validate(applied: DataFrame, max_null: float = MAX_NULL, min_distinct: float = MIN_DISTINCT, distinctness: str = "ratio", min_pages: int = MIN_PAGES, enabled: bool = True, tests: tuple[str, ...] = ("null", "distinct")) -> DataFrame:
    """Rules worth keeping: not null too often, and different from page to page.

    distinctness: `ratio` (at least min_distinct of the values differ),
    `strict` (all do) or `constant` (not all are the same).  Sections of fewer
    than min_pages prove nothing.  enabled=False keeps every rule.
    """
    rules = tested(applied)
    if not enabled:
        return rules
    keep = F.col("pages") >= min_pages
    if "null" in tests:
        keep = keep & (F.col("null_share") <= max_null)
    if "distinct" in tests:
        keep = keep & {"ratio": F.col("distinct_share") >= min_distinct, "strict": F.col("distinct_share") == 1, "constant": (F.col("values") > 1)}[distinctness]
    return rules.where(keep)


def of(rules: DataFrame, applied: DataFrame) -> DataFrame:
    return applied.join(rules.select("rule_id"), "rule_id", "left_semi")


_WORD = re.compile("[A-Za-z0-9]+")
VALID = "section string, page_id long, texts array<struct<region:string,text:string>>"


class _Form:
    """What trails of a page's leaves say of rules: those from each depth of a leaf, where each leads, and labels that one node bears."""

    __slots__ = ("from_depth", "leads", "once", "labels")

    def __init__(self, trails: list[list[dict]]):
        self.labels = [[x["label"] for x in t] for t in trails]
        self.from_depth, self.leads, bearers = [], {}, {}
        for i, trail in enumerate(trails):
            steps = [f"{x['label']}[{x['nth']}]" for x in trail]
            ways = [("^", "/".join(steps)), *((x["label"], "/".join(steps[d + 1 :])) for d, x in enumerate(trail))]
            self.from_depth.append(ways)
            for way in ways:
                self.leads[way] = -1 if way in self.leads else i
            for x in trail:
                bearers.setdefault(x["label"], set()).add(x["node"])
        self.once = [label for label, own in bearers.items() if len(own) == 1]


def valid_by_section(pages: DataFrame, unique_share: float = 0.30, min_pages: int = MIN_PAGES) -> DataFrame:
    """What generate(), apply(), validate() and of() give together, a section at a time, a row a page: section, page_id, texts of region and text.

    pages: section, page_id, html (plain: explore.words_of()) and tokens, those of the page that
    are keywords.  A rule is its section, `#` and the region.  For sections
    whose pages each fit in a worker and come once.
    """

    def settled(pages):
        """pages (page_id, form, texts, tokens) with their valid regions and these regions' texts."""
        pages = [p for p in pages if p[2]]
        forms, once, hit = Counter(p[1] for p in pages), Counter(), set()
        for form, n in forms.items():
            for label in form.once:
                once[label] += n
        for _, form, texts, asked in pages:
            if asked:
                asked = set(asked)
                hit.update((form, i) for i, text in enumerate(texts) if (form, i) not in hit and not asked.isdisjoint(_WORD.findall(text)))
        least, made = unique_share * len(pages), set()
        for form, i in hit:
            labels = form.labels[i]
            if labels:
                made.add(form.from_depth[i][max((d + 1 for d, label in enumerate(labels) if once[label] and once[label] >= least), default=0)])
        kept = []
        for rule in sorted(made):
            at = {form: form.leads.get(rule, -1) for form in forms}
            values = [texts[at[form]] for _, form, texts, _ in pages if at[form] >= 0]
            if values and len(pages) >= min_pages and 1 - len(values) / len(pages) <= MAX_NULL and len(set(values)) / len(values) >= MIN_DISTINCT:
                kept.append((f"{rule[0]}#{rule[1]}", at))
        for page_id, form, texts, _ in pages if kept else ():
            found = [(region, texts[at[form]]) for region, at in kept if at[form] >= 0]
            if found:
                yield page_id, found

    def run(batches, attributes):
        shapes, own, held, out = dom.Shapes(attributes, _Form), None, [], ([], [], [0], [], [])

        def end():
            for page_id, found in settled(held):
                out[0].append(own)
                out[1].append(page_id)
                out[3].extend(region for region, _ in found)
                out[4].extend(text for _, text in found)
                out[2].append(len(out[3]))
            held.clear()

        def batch():
            inner = pa.StructArray.from_arrays([pa.array(out[3], pa.string()), pa.array(out[4], pa.string())], names=["region", "text"])
            made = pa.RecordBatch.from_arrays([pa.array(out[0], pa.string()), pa.array(out[1], pa.int64()), pa.ListArray.from_arrays(pa.array(out[2], pa.int32()), inner)], names=["section", "page_id", "texts"])
            for column, start in zip(out, ([], [], [0], [], []), strict=True):
                column[:] = start
            return made

        for b in batches:
            for section, page_id, html, asked in zip(*(b.column(c).to_pylist() for c in ("section", "page_id", "html", "tokens")), strict=True):
                if section != own:
                    end()
                    own = section
                    if len(out[0]) >= 2_000:
                        yield batch()
                held.append((page_id, *shapes.read(html), asked))
        end()
        yield batch()

    return dom.leaves(pages.repartition("section").sortWithinPartitions("section"), "tag", (run, VALID, ("tokens",)))
