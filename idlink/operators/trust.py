"""Identifiers and rules that vouch for each other on a sparse bipartite graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from idlink.plans.state import forget, materialised, stored


def losers(tokens: DataFrame, candidates: DataFrame) -> DataFrame:
    """ident and section of tokens that stood in a region where another was chosen."""
    chosen = candidates.select("rule_id", "page_id", F.col("ident").alias("chosen"))
    return tokens.join(chosen, ["rule_id", "page_id"]).where(F.col("token") != F.col("chosen")).select(F.col("token").alias("ident"), "section").distinct()


def discarded_elsewhere(candidates: DataFrame, tokens: DataFrame) -> DataFrame:
    """ident, section and lost: 1 if a region of another section held the ident and lost it.

    Per ident it is enough to know how many sections discarded it, and which
    when it is one; no section is paired with another.
    """
    by_ident = losers(tokens, candidates).groupBy("ident").agg(F.count("*").alias("n"), F.min("section").alias("only"))
    own = candidates.select("ident", "section").distinct()
    lost = F.coalesce((F.col("n") >= 2) | (F.col("only") != F.col("section")), F.lit(False))
    return own.join(by_ident, "ident", "left").select("ident", "section", lost.cast("int").alias("lost"))


def reused_here(candidates: DataFrame, tokens: DataFrame, reuse: str = "contained") -> DataFrame:
    """ident, rule_id and reused: 1 if the rule gives the ident on another page of the section too.

    `contained`: the region holds it there; `chosen`: it is the choice there.
    """
    if reuse == "contained":
        held = tokens.select(F.col("token").alias("ident"), "rule_id", "page_id")
    else:
        held = candidates.select("ident", "rule_id", "page_id")
    twice = held.groupBy("ident", "rule_id").agg((F.count_distinct("page_id") > 1).cast("int").alias("reused"))
    return candidates.select("ident", "rule_id").distinct().join(twice, ["ident", "rule_id"])


def edges(candidates: DataFrame, tokens: DataFrame, use_lost: bool = True, use_reused: bool = True, reuse: str = "contained", graphs: tuple[DataFrame, DataFrame, int] | None = None) -> DataFrame:
    """ident, rule_id, section, lost, reused and the weight of each pair of an identifier and the rule that chose it.

    graphs (of numbered_rules(), of numbered_idents(), how many): what graph_edges() gives.
    """
    if graphs is not None:
        return graph_edges(candidates, tokens, *graphs)
    pairs = candidates.select("ident", "rule_id", "section").distinct()
    both = pairs.join(discarded_elsewhere(candidates, tokens), ["ident", "section"]).join(reused_here(candidates, tokens, reuse), ["ident", "rule_id"])
    terms = F.lit(1) + (F.col("lost") if use_lost else F.lit(0)) + (F.col("reused") if use_reused else F.lit(0))
    return both.select("ident", "rule_id", "section", "lost", "reused", (1.0 / terms).alias("w"))


def places(tokens: DataFrame, candidates: DataFrame) -> DataFrame:
    """section, rule_id, ident, the number of pages where the rule's region holds it, and of those where it is the choice.

    tokens: a row for each token of each region, once.  A token without a
    frequency is held and never chosen, so that it is no candidate anywhere.
    """
    held = tokens.select("section", "rule_id", F.col("token").alias("ident"), F.lit(1).alias("held"), F.lit(0).alias("chosen"))
    chosen = candidates.select("section", "rule_id", "ident", F.lit(0).alias("held"), F.lit(1).alias("chosen"))
    return held.unionByName(chosen).groupBy("section", "rule_id", "ident").agg(F.sum("held").alias("held"), F.sum("chosen").alias("chosen"))


def discards(places: DataFrame) -> DataFrame:
    """ident, the number n of sections that discarded it, and the least of them."""
    return places.where("held > chosen").select("ident", "section").distinct().groupBy("ident").agg(F.count("*").alias("n"), F.min("section").alias("only"))


def edges_of(places: DataFrame, discards: DataFrame) -> DataFrame:
    """What edges() gives, from places() and discards(); those of several sets of sections may come one after the other."""
    by_ident = discards.groupBy("ident").agg(F.sum("n").alias("n"), F.min("only").alias("only"))
    lost = F.coalesce((F.col("n") >= 2) | (F.col("only") != F.col("section")), F.lit(False)).cast("int")
    both = places.where("chosen > 0").join(by_ident, "ident", "left").select("ident", "rule_id", "section", lost.alias("lost"), (F.col("held") > 1).cast("int").alias("reused"))
    return both.withColumn("w", 1.0 / (F.lit(1) + F.col("lost") + F.col("reused")))


def _half(edges: DataFrame, beliefs: DataFrame, side: str, other: str) -> DataFrame:
    """Beliefs of one side as sums over the edges from the other's."""
    return edges.join(beliefs.select(F.col("key").alias(side), "belief"), side).groupBy(F.col(other).alias("key")).agg(F.sum(F.col("w") * F.col("belief")).alias("belief"))


def _normalised(beliefs: DataFrame, norm: str, groups: DataFrame | None) -> DataFrame:
    if groups is not None:
        beliefs = beliefs.join(groups, "key")
    by = W.partitionBy("part") if groups is not None else None
    size = {"max": F.max("belief"), "l1": F.sum("belief"), "l2": F.sqrt(F.sum(F.col("belief") ** 2))}[norm]
    if by is not None:
        return beliefs.select("key", (F.col("belief") / size.over(by)).alias("belief"))
    return beliefs.crossJoin(F.broadcast(beliefs.agg(size.alias("size")))).select("key", (F.col("belief") / F.col("size")).alias("belief"))


def delta(a: DataFrame, b: DataFrame) -> DataFrame:
    """The largest change of a belief."""
    return a.join(b.withColumnRenamed("belief", "other"), "key", "full").agg(F.max(F.abs(F.coalesce("belief", F.lit(0.0)) - F.coalesce("other", F.lit(0.0)))).alias("delta"))


def reinforce(edges: DataFrame, alpha: float = 0.5, eps: float = 1e-6, max_rounds: int = 60, norm: str = "max", scope: str = "global", graphs: int | None = None) -> tuple[DataFrame, DataFrame, int]:
    """Beliefs of identifiers and of rules (key, belief) at the fixed point, and the rounds it took.

    Each round sums a rule's identifiers from its weights, then the reverse,
    and divides by the largest (or another norm).  scope `component` divides
    within each connected part, `section` within each rule's section, `graph`
    within what stands before the first `|` of the keys, for several graphs at
    once.  Beliefs of identifiers only pass through a round, so that it is
    enough to divide those of the last one.  Rounds are written out, so that
    plans stay short and a lost executor costs one round; a single number a
    round comes to the driver, and none where eps is 0.  graphs: edges are
    those of so many graphs, for reinforce_graphs(), all max_rounds rounds.
    """
    if graphs is not None:
        if eps or norm != "max" or scope != "global":
            raise ValueError("several graphs go through a fixed number of rounds, divided by the largest")
        return *reinforce_graphs(edges, graphs, alpha, max_rounds), max_rounds
    groups = None
    if scope != "global":
        groups = _parts(edges, scope)
    edges = stored(edges.select("ident", "rule_id", "w"))
    rules = materialised(edges.select(F.col("rule_id").alias("key")).distinct().withColumn("belief", F.lit(float(alpha))))
    before, n = rules, 0
    while n < max_rounds:
        n += 1
        raw = _half(edges, rules, "rule_id", "ident")
        before, rules = rules, materialised(_normalised(_half(edges, raw, "ident", "rule_id"), norm, groups and groups[1]))
        if eps > 0:
            change = delta(rules, before).first()[0]
            if change is None or change < eps:
                break
    idents = materialised(_normalised(_half(edges, before, "rule_id", "ident"), norm, groups and groups[0]))
    return idents, rules, n


def _parts(edges: DataFrame, scope: str) -> tuple[DataFrame, DataFrame]:
    """For identifiers and for rules: key and part within which beliefs are divided."""
    if scope == "section":
        rules = edges.select(F.col("rule_id").alias("key"), F.col("section").alias("part")).distinct()
        return edges.groupBy(F.col("ident").alias("key")).agg(F.lit("all").alias("part")), rules
    if scope == "graph":
        return tuple(edges.select(F.col(c).alias("key"), F.substring_index(c, "|", 1).alias("part")).distinct() for c in ("ident", "rule_id"))
    from idlink.operators.link import connected

    parts = connected(edges.select(F.concat(F.lit("i"), "ident").alias("a"), F.concat(F.lit("r"), "rule_id").alias("b")))
    side = lambda c: materialised(parts.where(F.substring("node", 1, 1) == c).select(F.expr("substring(node, 2)").alias("key"), F.col("component").alias("part")))
    return side("i"), side("r")


def keep(beliefs: DataFrame, threshold: float = 0.5) -> DataFrame:
    return beliefs.where(F.col("belief") > threshold)


def kept(candidates: DataFrame, idents: DataFrame, rules: DataFrame, threshold: float = 0.5) -> DataFrame:
    """Candidates whose identifier and whose rule are believed beyond the threshold."""
    rules = keep(rules, threshold).select(F.col("key").alias("rule_id"))
    return candidates.join(keep(idents, threshold).select(F.col("key").alias("ident")), "ident", "left_semi").join(rules, "rule_id", "left_semi")


def keep_relative(rule_beliefs: DataFrame, edges: DataFrame, threshold: float = 0.5, graphs: int | None = None) -> DataFrame:
    """Rules whose belief exceeds the threshold's share of the best in their section; graphs: by relative_bits(), with the numbered rules for edges."""
    if graphs is not None:
        return relative_bits(rule_beliefs, edges, graphs, threshold)
    sections = edges.select(F.col("rule_id").alias("key"), "section").distinct()
    best = F.max("belief").over(W.partitionBy("section"))
    return rule_beliefs.join(sections, "key").withColumn("best", best).where(F.col("belief") > threshold * F.col("best")).select("key", "section", "belief")


def sweep(beliefs: DataFrame, thresholds: list[float]) -> DataFrame:
    """How many beliefs each threshold keeps."""
    each = F.explode(F.array(*map(F.lit, thresholds))).alias("threshold")
    return beliefs.select("belief", each).groupBy("threshold").agg(F.sum((F.col("belief") > F.col("threshold")).cast("long")).alias("kept"), F.count("*").alias("all"))


def numbered_rules(rules: DataFrame) -> DataFrame:
    """section, rule_id and graphs (bits: the graphs that have the rule) with a number of the rule, rule, and one of its section, place.

    Rules come once each.  Numbers are those of this one call.
    """
    numbered = stored(rules.select("section", "rule_id", "graphs", F.monotonically_increasing_id().alias("rule")))
    out = stored(numbered.withColumn("place", F.min("rule").over(W.partitionBy("section"))))
    forget(numbered)
    return out


def numbered_idents(candidates: DataFrame) -> DataFrame:
    """ident, the graphs that have it, its least count of pages, and a number, node, of identifiers of candidates (ident, graphs, pages)."""
    idents = candidates.groupBy("ident").agg(F.bit_or("graphs").alias("graphs"), F.min("pages").alias("pages"))
    return stored(idents.withColumn("node", F.monotonically_increasing_id()))


def _bit(column: str, g: int):
    return F.col(column).bitwiseAND(1 << g) != 0


def graph_edges(candidates: DataFrame, tokens: DataFrame, rules: DataFrame, idents: DataFrame, n: int) -> DataFrame:
    """What edges() gives of n graphs at once, by numbers: node, rule, place, graphs, lost (bits, by graph) and reused.

    Each graph has the candidates and the tokens of its own rules, so that an
    identifier may have been discarded in one graph and not in another.
    candidates and tokens: section, rule_id, page_id and ident or token, of any
    rules; where both come hash-partitioned by section only identifiers meet.
    Per identifier the least and the largest place that discarded it are
    enough: another section did if one of them isn't the edge's own.
    """
    held = places(tokens, candidates).where("chosen > 0 or held > chosen")
    numbers = rules.select("section", "rule_id", "rule", "place", "graphs").repartition("section").hint("shuffle_hash")
    held = stored(held.join(numbers, ["section", "rule_id"]).select("rule", "place", "graphs", "ident", "held", "chosen"))
    bounds = [f(F.when(_bit("graphs", g), F.col("place"))).alias(f"{name}{g}") for g in range(n) for f, name in ((F.min, "least"), (F.max, "most"))]
    lost = held.where("held > chosen").groupBy("ident").agg(*bounds)
    known = idents.select("ident", "node").join(lost, "ident", "left")
    other = lambda g: (F.col(f"least{g}") != F.col("place")) | (F.col(f"most{g}") != F.col("place"))
    elsewhere = bits([_bit("graphs", g) & other(g) for g in range(n)])
    met = held.where("chosen > 0").join(known.hint("shuffle_hash"), "ident")
    edges = stored(met.select("node", "rule", "place", "graphs", elsewhere.alias("lost"), (F.col("held") > 1).cast("int").alias("reused")))
    forget(held)
    return edges


def reinforce_graphs(edges: DataFrame, n: int, alpha: float = 0.5, rounds: int = 5) -> tuple[DataFrame, DataFrame]:
    """What reinforce() gives of n graphs at once, divided by each graph's largest: key and a belief for each graph, b0, b1, ... (null outside it).

    edges: of graph_edges(); an edge and its two sums stand for all graphs.
    """
    b = [f"b{g}" for g in range(n)]
    weight = lambda g: F.when(_bit("graphs", g), 1.0 / (F.lit(1) + F.when(_bit("lost", g), 1).otherwise(0) + F.col("reused")))

    def half(beliefs, side, other):
        met = edges.select("node", "rule", "graphs", "lost", "reused").join(beliefs.withColumnRenamed("key", side).hint("shuffle_hash"), side)
        return met.groupBy(F.col(other).alias("key")).agg(*(F.sum(weight(g) * F.col(b[g])).alias(b[g]) for g in range(n)))

    def divided(beliefs):
        most = beliefs.agg(*(F.max(x).alias(x) for x in b)).first()
        return beliefs.select("key", *((F.col(x) / F.lit(most[x])).alias(x) for x in b))

    start = edges.groupBy(F.col("rule").alias("key")).agg(F.bit_or("graphs").alias("graphs"))
    written = stored(start.select("key", *(F.when(_bit("graphs", g), F.lit(float(alpha))).alias(b[g]) for g in range(n))))
    rules = written
    for i in range(rounds):
        idents, old = stored(half(rules, "rule", "node")), written
        written = stored(half(idents, "node", "rule"))
        rules = divided(written)
        if i < rounds - 1:
            forget(idents)
        forget(old)
    return divided(idents), rules


def relative_bits(beliefs: DataFrame, rules: DataFrame, n: int, threshold: float = 0.5) -> DataFrame:
    """Numbers of rules, with the graphs (bits, kept) in which keep_relative() keeps them."""
    best = [F.max(f"b{g}").over(W.partitionBy("place")).alias(f"best{g}") for g in range(n)]
    rows = rules.select(F.col("rule").alias("key"), "place").join(beliefs, "key").select("*", *best)
    return rows.select(F.col("key").alias("rule"), bits([F.col(f"b{g}") > threshold * F.col(f"best{g}") for g in range(n)]).alias("kept"))


def bits(flags: list):
    """The flags as bits of a number; a null is none."""
    out = F.lit(0)
    for g, flag in enumerate(flags):
        out = out + F.when(flag, 1 << g).otherwise(0)
    return out
