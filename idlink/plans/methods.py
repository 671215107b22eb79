"""Queries of the linkage methods, their baselines, measures and experiments, with SQL twins.

Each is Query(name, DataFrame function, SQL or None).  The SQL builds on one
chain of common table expressions over the base tables.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from idlink.operators import baselines, dom, explore, link, measure, resolve, rules, sections, seeds, select, tokens, trust
from idlink.plans.state import forget, materialised, stored
from idlink.sources import catalog
from idlink.sources.tables import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

SHARES = (0.05, 0.2, 0.5, 1.0)
SPLIT = r"list_distinct(list_filter(string_split_regex({0}, '[^\p{{L}}\p{{N}}]+'), lambda x: x <> ''))"


def _gid(k: str) -> str:
    return f"'G' || upper(substr(md5('g' || ({k})::BIGINT), 1, 7))"


CP = f"""
sold AS (SELECT DISTINCT l_suppkey AS s, l_partkey AS k FROM lineitem WHERE l_partkey % (1 + l_suppkey % 20) = 0),
cp AS (
  SELECT s || ':' || p_type AS section, s * 1000000000 + k AS page_id, s AS site, k AS truth, {_gid("k")} AS gid, p_name, p_brand, p_type, p_size,
         concat_ws(' ', p_name, p_brand, CASE WHEN (7 * k + 13 * s) % 100 >= 9 THEN {_gid("k")} END) AS headline,
         CASE WHEN (k + s) % 3 <> 0 THEN 'model ' || {_gid("k")} END AS spec,
         CASE WHEN (3 * k + s) % 5 < 2 THEN 'Refurbished ' || {_gid("k")} END AS used,
         'free shipping from ' || s AS banner,
         'see also ' || {_gid("(13 * s + k % 3) % (SELECT count(*) FROM part)")} AS related,
         'ref L' || ((7919 * k + 104729 * s) % 999983)::BIGINT AS sku,
         CASE WHEN (11 * k + s) % 4 = 0 THEN 'accessories pack' ELSE 'fits ' || p_type || ' size ' || p_size END AS note
  FROM sold JOIN part ON k = p_partkey)"""
AP = CP + ",\nap AS (" + " UNION ALL ".join(f"SELECT section, section || '#{r}' AS rule_id, '{r}' AS region, page_id, {r} AS text FROM cp" for r in catalog.REGIONS) + ")"
SIZES = CP + ",\nsizes AS (SELECT section, count(*) AS n_pages FROM cp GROUP BY section)"
TESTED = """,
tested AS (
  SELECT section, rule_id, count(*) AS pages, 1 - count(text) / count(*) AS null_share,
         CASE WHEN count(text) > 0 THEN count(DISTINCT text) / count(text) END AS distinct_share, count(DISTINCT text) AS values
  FROM ap GROUP BY section, rule_id),
valid AS (SELECT * FROM tested WHERE pages >= 5 AND null_share <= 0.5 AND distinct_share >= 0.9)"""
TOK = rf""",
tok AS (SELECT section, rule_id, page_id, unnest({SPLIT.format("text")}) AS token FROM ap WHERE text IS NOT NULL),
df AS (SELECT token, count(DISTINCT page_id) AS pages, count(*) AS occurrences FROM tok GROUP BY token)"""
CAND = """,
vtok AS (SELECT * FROM tok WHERE rule_id IN (SELECT rule_id FROM valid)),
cand AS (
  SELECT section, rule_id, page_id, token AS ident, pages FROM vtok JOIN df USING (token)
  QUALIFY row_number() OVER (PARTITION BY rule_id, page_id ORDER BY pages, token) = 1)"""
EDGES = """,
losers AS (SELECT DISTINCT token AS ident, v.section FROM vtok v JOIN cand c USING (rule_id, page_id) WHERE token <> ident),
pairs AS (SELECT DISTINCT ident, rule_id, section FROM cand),
flags AS (
  SELECT ident, rule_id, section,
         (EXISTS (SELECT 1 FROM losers l WHERE l.ident = p.ident AND l.section <> p.section))::INT AS lost,
         ((SELECT count(DISTINCT page_id) FROM vtok v WHERE v.token = p.ident AND v.rule_id = p.rule_id) > 1)::INT AS reused
  FROM pairs p)"""
CHAIN = AP + TESTED + TOK + CAND
GRAPH = CHAIN + EDGES + ",\nedges AS (SELECT *, 1.0::DOUBLE / (1 + lost + reused) AS w FROM flags)"


NORMS = {"max": "max(x) OVER ({})", "l1": "sum(x) OVER ({})", "l2": "sqrt(sum(x * x) OVER ({}))"}


def _unrolled(n: int, norm: str = "max", idents: str = "", by_rule: str = "") -> str:
    """Rounds of reinforcement; idents and by_rule: what beliefs are divided within."""
    out = ",\nr0 AS (SELECT DISTINCT rule_id, 0.5::DOUBLE AS b FROM edges)"
    for i in range(1, n + 1):
        out += f""",
i{i} AS (SELECT ident, x / {NORMS[norm].format(idents)} AS b
  FROM (SELECT ident, sum(w * b) AS x FROM edges JOIN r{i - 1} USING (rule_id) GROUP BY ident)),
r{i} AS (SELECT rule_id, x / {NORMS[norm].format(by_rule)} AS b
  FROM (SELECT rule_id, sum(w * b) AS x FROM edges JOIN i{i} USING (ident) GROUP BY rule_id))"""
    return out


BELIEFS = GRAPH + _unrolled(5)
#: What Algorithm 1's thresholds keep, and what a cut relative to the section's best rule keeps.
PLAIN = """,
kept AS (SELECT * FROM cand WHERE ident IN (SELECT ident FROM i5 WHERE b > 0.5) AND rule_id IN (SELECT rule_id FROM r5 WHERE b > 0.5))"""
RELATIVE = """,
kept AS (SELECT * FROM cand WHERE rule_id IN (
  SELECT rule_id FROM (SELECT rule_id, b, max(b) OVER (PARTITION BY split_part(rule_id, '#', 1)) AS best FROM r5) WHERE b > 0.5 * best))"""
RESOLVED = """,
basket AS (SELECT DISTINCT section, ident FROM kept),
companions AS (
  SELECT a.ident AS ident_a, b.ident AS ident_b, count(*) AS n_sections
  FROM basket a JOIN basket b ON a.section = b.section AND a.ident < b.ident GROUP BY 1, 2 HAVING count(*) >= 2),
reliable AS (SELECT ident, count(*) AS n_companions FROM (SELECT ident_a AS ident FROM companions UNION ALL SELECT ident_b FROM companions) GROUP BY ident),
hc AS (SELECT * FROM kept WHERE ident IN (SELECT ident FROM reliable))"""
LINKED = BELIEFS + RELATIVE + RESOLVED


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


# the catalogue pages' chain


def _applied(spark, d, regions=catalog.REGIONS, **options):
    return catalog.applied(catalog.pages(spark, d, **options), regions)


def _tokens(spark, d):
    return tokens.exploded(_applied(spark, d))


def _kept_tokens(spark, d):
    applied = _applied(spark, d)
    return tokens.exploded(rules.of(rules.validate(applied), applied))


def _frequency(spark, d):
    return tokens.document_frequency(_tokens(spark, d))


def _candidates(spark, d, basis="collection"):
    return select.choose(_kept_tokens(spark, d), _frequency(spark, d), basis)


def _edges(spark, d, **options):
    words = materialised(_kept_tokens(spark, d))
    return trust.edges(materialised(select.choose(words, _frequency(spark, d))), words, **options)


def _filtered(spark, d, relative=True, every=None, frequency=None, **options):
    """Candidates of validated rules, and what the belief filter keeps of them; every: the pages nested, where they are at hand."""
    pages = stored(catalog.nested(catalog.pages(spark, d, dealt=True, **options))) if every is None else every
    valid = stored(select.validated(pages.select("section", "page_id", "texts").repartition("section")))
    frequency = tokens.page_frequency(pages) if frequency is None else frequency
    candidates = stored(select.choose_nested(valid, frequency).repartition("section"))
    if every is None:
        forget(pages)
    whole = F.lit(1).alias("graphs")
    rules_of = trust.numbered_rules(candidates.select("section", "rule_id", whole).repartition("section").distinct())
    idents = trust.numbered_idents(candidates.select("ident", "pages", whole))
    words = tokens.exploded(catalog.unnested(valid.repartition("section")))
    edges = trust.edges(candidates.repartition("section"), words, graphs=(rules_of, idents, 1))
    forget(valid)
    by_ident, by_rule, _ = trust.reinforce(edges, eps=0.0, max_rounds=5, graphs=1)
    forget(edges)
    if relative:
        keep = trust.keep_relative(by_rule, rules_of, graphs=1).where("kept = 1")
        kept = candidates.join(keep.join(rules_of, "rule").select("rule_id"), "rule_id", "left_semi")
    else:
        named = lambda beliefs, names, number, name: beliefs.join(names.select(F.col(number).alias("key"), name), "key").select(F.col(name).alias("key"), F.col("b0").alias("belief"))
        kept = trust.kept(candidates, named(by_ident, idents, "node", "ident"), named(by_rule, rules_of, "rule", "rule_id"))
    return candidates, stored(kept.select(*candidates.columns))


def _believed(spark, d, relative=True, **options):
    """Candidates, what the belief filter keeps of them, and of those the ones of reliable identifiers."""
    candidates, kept = _filtered(spark, d, relative, **options)
    reliable = resolve.reliable(resolve.companions(kept))
    return candidates, kept, materialised(kept.join(reliable.select("ident"), "ident", "left_semi").select(*candidates.columns))


def _linkable(spark, d):
    return _believed(spark, d)[2]


def _sizes(spark, d):
    return sections.sizes(catalog.pages(spark, d))


# sections, tokens, choice


@query("section_sizes", f"WITH {SIZES} SELECT section, n_pages FROM sizes")
def _(spark, d):
    return _sizes(spark, d)


HEAD_TAIL = """
, by_size AS (SELECT {mass}, {mass} * count(*) AS held FROM {table} GROUP BY {mass}),
cut AS (SELECT min({mass}) AS threshold FROM (SELECT {mass}, sum(held) OVER (ORDER BY {mass} DESC) - held AS above, sum(held) OVER () AS total FROM by_size) WHERE 2 * above < total),
classes AS (SELECT {key}, {mass}, CASE WHEN {mass} >= threshold THEN 'head' ELSE 'tail' END AS class FROM {table}, cut)"""


@query("section_head_tail_catalogue", f"WITH {SIZES} {HEAD_TAIL.format(mass='n_pages', table='sizes', key='section')} SELECT section, n_pages, class FROM classes")
def _(spark, d):
    return sections.head_tail(_sizes(spark, d))


RP = r"rp AS (SELECT page_id, html, url, regexp_extract(url, '(?s)^[^:/?#]+://([^/?#]*)/?([^/?#]*)', 1) AS host, regexp_extract(url, '(?s)^[^:/?#]+://([^/?#]*)/?([^/?#]*)', 2) AS category, concat_ws('/', host, category) AS section FROM pages)"


@query("section_assign", f"WITH {RP} SELECT page_id, host, category, section FROM rp")
def _(spark, d):
    return sections.assign(table(spark, d, "pages", ["page_id", "url"])).select("page_id", "host", "category", "section")


@query("section_head_tail_pages", f"WITH {RP}, sizes AS (SELECT section, count(*) AS n_pages FROM rp GROUP BY section) {HEAD_TAIL.format(mass='n_pages', table='sizes', key='section')} SELECT section, n_pages, class FROM classes")
def _(spark, d):
    return sections.head_tail(sections.sizes(sections.assign(table(spark, d, "pages", ["page_id", "url"]))))


@query("section_head_tail_documents", f"WITH sizes AS (SELECT concat_ws('/', source, lang) AS section, count(*) AS n_pages FROM documents GROUP BY 1) {HEAD_TAIL.format(mass='n_pages', table='sizes', key='section')} SELECT section, n_pages, class FROM classes")
def _(spark, d):
    docs = table(spark, d, "documents", ["source", "lang"]).withColumn("section", F.concat_ws("/", "source", "lang"))
    return sections.head_tail(sections.sizes(docs))


OCC = ", occ AS (SELECT ident, count(DISTINCT page_id) AS n_occ FROM cand GROUP BY ident)"


@query("ident_head_tail", f"WITH {CHAIN} {OCC} {HEAD_TAIL.format(mass='n_occ', table='occ', key='ident')} SELECT ident, n_occ, class FROM classes")
def _(spark, d):
    return sections.head_tail(explore.popularity(_candidates(spark, d), "pages").withColumnRenamed("popularity", "n_occ"), "n_occ", "ident")


@query("token_df", f"WITH {AP} {TOK} SELECT * FROM df")
def _(spark, d):
    return _frequency(spark, d)


@query("token_occurrences", f"WITH {AP}, every AS (SELECT page_id, unnest(list_filter(string_split_regex(text, '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '')) AS token FROM ap WHERE text IS NOT NULL) SELECT token, count(DISTINCT page_id) AS pages, count(*) AS occurrences FROM every GROUP BY token")
def _(spark, d):
    return tokens.document_frequency(tokens.exploded(_applied(spark, d), distinct=False))


@query("rarity", f"WITH {AP} {TOK} SELECT token, pages, occurrences, round(ln((SELECT count(DISTINCT page_id) FROM cp) / pages), 9) AS rarity FROM df")
def _(spark, d):
    return tokens.rarity(_frequency(spark, d), tokens.collection_size(_applied(spark, d))).withColumn("rarity", F.round("rarity", 9))


@query("rarity_regions", f"WITH {AP} {TOK}, held AS (SELECT token, count(*) AS pages FROM tok GROUP BY token) SELECT token, pages, pages AS occurrences, round(ln((SELECT count(*) FROM ap WHERE text IS NOT NULL) / pages), 9) AS rarity FROM held")
def _(spark, d):
    """Rarity among regions of pages, not pages."""
    found = tokens.document_frequency(_tokens(spark, d), "region")
    return tokens.rarity(found, tokens.collection_size(_applied(spark, d), "region")).withColumn("rarity", F.round("rarity", 9))


@query("rarity_by_occurrences", f"WITH {AP} {TOK} SELECT token, pages, occurrences, round(ln((SELECT count(DISTINCT page_id) FROM cp) / occurrences), 9) AS rarity FROM df")
def _(spark, d):
    return tokens.rarity(_frequency(spark, d), tokens.collection_size(_applied(spark, d)), "occurrences").withColumn("rarity", F.round("rarity", 9))


@query("choose_ident", f"WITH {CHAIN} SELECT * FROM cand")
def _(spark, d):
    return _candidates(spark, d)


@query("choose_ident_local", f"WITH {CHAIN}, ldf AS (SELECT section, token, count(DISTINCT page_id) AS pages FROM vtok GROUP BY section, token) SELECT v.section, rule_id, page_id, token AS ident, ldf.pages FROM vtok v JOIN ldf USING (section, token) QUALIFY row_number() OVER (PARTITION BY rule_id, page_id ORDER BY ldf.pages, token) = 1")
def _(spark, d):
    return _candidates(spark, d, "section")


@query("rank_tokens", f"WITH {CHAIN} SELECT section, rule_id, page_id, token, pages, row_number() OVER (PARTITION BY rule_id, page_id ORDER BY pages, token)::INT AS place FROM vtok JOIN df USING (token) QUALIFY place <= 3")
def _(spark, d):
    return select.rank(_kept_tokens(spark, d), _frequency(spark, d), 3)


# validation


VALID_COLUMNS = "section, rule_id, pages, round(null_share, 9) AS null_share, round(distinct_share, 9) AS distinct_share, values"


def _rounded(rule_rows):
    return rule_rows.withColumns({c: F.round(c, 9) for c in ("null_share", "distinct_share")})


for _name, _where, _options in (
    ("validate_off", "true", {"enabled": False}),
    ("validate_nulls", "pages >= 5 AND null_share <= 0.5", {"tests": ("null",)}),
    ("validate_distinct", "pages >= 5 AND distinct_share >= 0.9", {"tests": ("distinct",)}),
    ("validate_both", "pages >= 5 AND null_share <= 0.5 AND distinct_share >= 0.9", {}),
    ("validate_strict", "pages >= 5 AND null_share <= 0.5 AND distinct_share = 1", {"distinctness": "strict"}),
    ("validate_constant", "pages >= 5 AND null_share <= 0.5 AND values > 1", {"distinctness": "constant"}),
):
    query(_name, f"WITH {AP} {TESTED} SELECT {VALID_COLUMNS} FROM tested WHERE {_where}")(lambda spark, d, o=_options: _rounded(rules.validate(_applied(spark, d), **o)))


@query("validation_audit", f"WITH {AP} {TESTED} SELECT CASE WHEN null_share > 0.5 THEN 'null' WHEN distinct_share >= 0.9 THEN 'kept' ELSE 'duplicate' END AS reason, count(*) AS n_rules FROM tested WHERE pages >= 5 GROUP BY 1")
def _(spark, d):
    return measure.validation_audit(rules.tested(_applied(spark, d)).where("pages >= 5"))


@query("rule_counts", f"WITH {AP} {TESTED} SELECT section, count(*) AS n_rules FROM valid GROUP BY section")
def _(spark, d):
    return measure.rule_counts(rules.validate(_applied(spark, d)))


# trust


@query("discarded_elsewhere", f"WITH {CHAIN} {EDGES} SELECT DISTINCT ident, section, lost FROM flags")
def _(spark, d):
    words = _kept_tokens(spark, d)
    return trust.discarded_elsewhere(select.choose(words, _frequency(spark, d)), words)


@query("reused_here", f"WITH {CHAIN} {EDGES} SELECT ident, rule_id, reused FROM flags")
def _(spark, d):
    words = _kept_tokens(spark, d)
    return trust.reused_here(select.choose(words, _frequency(spark, d)), words)


@query("reused_here_chosen", f"WITH {CHAIN} SELECT ident, rule_id, (count(DISTINCT page_id) > 1)::INT AS reused FROM cand GROUP BY ident, rule_id")
def _(spark, d):
    words = _kept_tokens(spark, d)
    return trust.reused_here(select.choose(words, _frequency(spark, d)), words, "chosen")


for _name, _terms, _options in (
    ("trust_edges", "lost + reused", {}),
    ("trust_edges_lost_only", "lost", {"use_reused": False}),
    ("trust_edges_reused_only", "reused", {"use_lost": False}),
    ("trust_edges_flat", "0", {"use_lost": False, "use_reused": False}),
):
    query(_name, f"WITH {CHAIN} {EDGES} SELECT ident, rule_id, section, lost, reused, round(1.0::DOUBLE / (1 + {_terms}), 9) AS w FROM flags")(lambda spark, d, o=_options: _edges(spark, d, **o).withColumn("w", F.round("w", 9)))


def _beliefs(spark, d, rounds=5, **options):
    edges = materialised(_edges(spark, d))
    idents, by_rule, _ = trust.reinforce(edges, eps=0.0, max_rounds=rounds, **options)
    return edges, idents, by_rule


@query("reinforce_r5", f"WITH {BELIEFS} SELECT 'ident' AS kind, ident AS key, round(b, 6) AS belief FROM i5 UNION ALL SELECT 'rule', rule_id, round(b, 6) FROM r5")
def _(spark, d):
    _, idents, by_rule = _beliefs(spark, d)
    row = lambda df, kind: df.select(F.lit(kind).alias("kind"), "key", F.round("belief", 6).alias("belief"))
    return row(idents, "ident").unionByName(row(by_rule, "rule"))


@query("keep_half", f"WITH {BELIEFS} SELECT 'ident' AS kind, ident AS key FROM i5 WHERE b > 0.5 UNION ALL SELECT 'rule', rule_id FROM r5 WHERE b > 0.5")
def _(spark, d):
    _, idents, by_rule = _beliefs(spark, d)
    return trust.keep(idents).select(F.lit("ident").alias("kind"), "key").unionByName(trust.keep(by_rule).select(F.lit("rule").alias("kind"), "key"))


@query("keep_section_relative", f"WITH {BELIEFS}, sec AS (SELECT DISTINCT rule_id, section FROM edges) SELECT rule_id AS key, section, round(b, 6) AS belief FROM (SELECT *, max(b) OVER (PARTITION BY section) AS best FROM r5 JOIN sec USING (rule_id)) WHERE b > 0.5 * best")
def _(spark, d):
    edges, _, by_rule = _beliefs(spark, d)
    return trust.keep_relative(by_rule, edges).withColumn("belief", F.round("belief", 6))


SWEPT = (0.1, 0.3, 0.5, 0.7, 0.9)


@query("threshold_sweep", f"WITH {BELIEFS} SELECT threshold::DOUBLE AS threshold, count(*) FILTER (b > threshold) AS kept, count(*) AS \"all\" FROM r5, (SELECT unnest([{', '.join(map(str, SWEPT))}]) AS threshold) GROUP BY threshold")
def _(spark, d):
    return trust.sweep(_beliefs(spark, d)[2], list(SWEPT))


@query("reinforce_components")
def _(spark, d):
    return _beliefs(spark, d, scope="component")[2]


@query("reinforce_sections", f"""WITH {GRAPH} {_unrolled(5, by_rule="PARTITION BY split_part(rule_id, '#', 1)")}
SELECT rule_id AS key, round(b, 6) AS belief FROM r5""")
def _(spark, d):
    return _beliefs(spark, d, scope="section")[2].withColumn("belief", F.round("belief", 6))


for _norm in ("l1", "l2"):
    query(f"reinforce_{_norm}", f"WITH {GRAPH} {_unrolled(5, _norm)} SELECT rule_id AS key, round(b, 6) AS belief FROM r5")(
        lambda spark, d, n=_norm: _beliefs(spark, d, norm=n)[2].withColumn("belief", F.round("belief", 6))
    )


EXAMPLE = (("a", "r1", 1.0), ("a", "r2", 1.0), ("a", "r3", 1.0), ("a", "r4", 1.0), ("a", "r5", 1.0), ("a", "r6", 1.0), ("b", "r1", 1.0), ("b", "r3", 1.0), ("b", "r5", 1.0), ("b", "r6", 1.0), ("c", "r1", 1.0), ("c", "r2", 1.0), ("c", "r3", 1.0), ("d", "r2", 0.5), ("e", "r4", 0.5))


@query("worked_beliefs", "WITH edges AS (SELECT event_type AS ident, user_id::VARCHAR AS rule_id, count(*)::DOUBLE AS w FROM events GROUP BY 1, 2)" + _unrolled(40) + " SELECT ident AS key, round(b, 3) AS belief FROM i40 UNION ALL SELECT rule_id, round(b, 3) FROM r40")
def _(spark, d):
    """The fixed point between types of event and users, weighted by how often they meet."""
    events = table(spark, d, "events", ["event_type", "user_id"])
    edges = events.groupBy(F.col("event_type").alias("ident"), F.col("user_id").cast("string").alias("rule_id")).agg(F.count("*").cast("double").alias("w"))
    idents, by_rule, _ = trust.reinforce(edges, eps=1e-9)
    return idents.unionByName(by_rule).withColumn("belief", F.round("belief", 3))


# exploration steps


@query("popularity", f"WITH {CHAIN} SELECT ident, count(DISTINCT section) AS popularity FROM cand GROUP BY ident")
def _(spark, d):
    return explore.popularity(_candidates(spark, d))


MICRO = CP + r""",
md AS (SELECT page_id, section, CASE site % 5 WHEN 0 THEN 'productID' WHEN 1 THEN 'sku' WHEN 2 THEN 'mpn' WHEN 3 THEN 'model' ELSE 'gtin13' END AS prop, gid AS value FROM cp WHERE ('0x' || substr(md5('m' || site), 1, 4))::BIGINT % 5 = 0),
seeds AS (SELECT ident, CASE WHEN ('0x' || substr(md5('seed' || ident), 1, 8))::BIGINT / 4294967296.0 < 0.1 THEN 'seed' ELSE 'heldout' END AS role FROM (SELECT DISTINCT value AS ident FROM md))"""


def _seeds(spark, d, pages=None):
    return seeds.from_microdata(catalog.microdata(catalog.pages(spark, d) if pages is None else pages))


@query("seeds_split", f"WITH {MICRO} SELECT * FROM seeds")
def _(spark, d):
    return _seeds(spark, d)


@query("microdata_only", f"WITH {MICRO} SELECT DISTINCT page_id, section, value AS ident FROM md")
def _(spark, d):
    return baselines.microdata_only(catalog.microdata(catalog.pages(spark, d)))


SEEDED = CHAIN + MICRO[len(CP) :]


@query("next_keywords", f"WITH {SEEDED} SELECT ident, count(DISTINCT section) AS popularity FROM cand WHERE ident NOT IN (SELECT ident FROM seeds WHERE role = 'seed') GROUP BY ident ORDER BY popularity DESC, ident LIMIT 50")
def _(spark, d):
    return explore.next_keywords(explore.popularity(_candidates(spark, d)), _seeds(spark, d).where("role = 'seed'"), 50)


@query("next_keywords_random", f"WITH {SEEDED} SELECT DISTINCT ident FROM cand WHERE ident NOT IN (SELECT ident FROM seeds WHERE role = 'seed') ORDER BY md5('1:1:' || ident), ident LIMIT 50")
def _(spark, d):
    return explore.UniformRandom(50, 1).keywords(explore.popularity(_candidates(spark, d)), _seeds(spark, d).where("role = 'seed'"), 1)


@query("search_hits", f"WITH {SEEDED} SELECT token, section, page_id, rule_id FROM tok WHERE token IN (SELECT ident FROM seeds WHERE role = 'seed')")
def _(spark, d):
    return explore.search(tokens.postings(_applied(spark, d)), _seeds(spark, d).where("role = 'seed'"))


GATED = ", hits AS (SELECT section, count(DISTINCT page_id) AS hits FROM tok WHERE token IN (SELECT ident FROM seeds WHERE role = 'seed') GROUP BY section), sizes AS (SELECT section, count(*) AS n_pages FROM cp GROUP BY section), gated AS (SELECT section, hits, n_pages FROM hits JOIN sizes USING (section) WHERE hits >= 5 OR hits >= 0.1 * n_pages)"


def _gated(spark, d):
    hits = explore.search(tokens.postings(_applied(spark, d)), _seeds(spark, d).where("role = 'seed'"))
    return explore.gate(explore.matches(hits), _sizes(spark, d), 5, 0.1)


@query("section_gate", f"WITH {SEEDED} {GATED} SELECT * FROM gated")
def _(spark, d):
    return _gated(spark, d)


@query("round_budget", f"WITH {SEEDED} {GATED} SELECT section, hits, n_pages, sum(n_pages) OVER (ORDER BY hits DESC, section ROWS UNBOUNDED PRECEDING)::BIGINT AS cost FROM gated QUALIFY cost <= 500 OR cost = n_pages")
def _(spark, d):
    return explore.bound(_gated(spark, d), 500, [F.desc("hits")])


# resolution and linking


@query("companions", f"WITH {LINKED} SELECT * FROM companions")
def _(spark, d):
    return resolve.companions(_filtered(spark, d)[1])


@query("reliable_ids", f"WITH {LINKED} SELECT * FROM reliable")
def _(spark, d):
    return resolve.reliable(resolve.companions(_filtered(spark, d)[1]))


BASKETS = {"s1": "ABC", "s2": "BCtu", "s3": "BCD", "s4": "ABCm", "s5": "ACmn", "s6": "tuv"}


#: A user's day is a basket, of the types of event on it.
DAYS = "SELECT DISTINCT user_id || ':' || strftime(ts, '%Y-%m-%d') AS section, event_type AS ident FROM events"


@query("basket_pairs", f"WITH basket AS ({DAYS}) SELECT a.ident AS ident_a, b.ident AS ident_b, count(*) AS n_sections FROM basket a JOIN basket b ON a.section = b.section AND a.ident < b.ident GROUP BY 1, 2")
def _(spark, d):
    """Types of event by the number of users' days that have both."""
    events = table(spark, d, "events", ["user_id", "ts", "event_type"])
    return resolve.companions(events.select(F.concat(F.col("user_id").cast("string"), F.lit(":"), F.date_format("ts", "yyyy-MM-dd")).alias("section"), F.col("event_type").alias("ident")), 1)


@query("ident_kind", f"WITH {CHAIN} SELECT ident, count(DISTINCT section) AS n_sections, CASE WHEN count(DISTINCT section) > 1 THEN 'global' ELSE 'local' END AS kind FROM cand GROUP BY ident")
def _(spark, d):
    return resolve.kind(_candidates(spark, d))


@query("link_groups", f"WITH {LINKED} SELECT ident, 'all' AS sense, count(DISTINCT page_id) AS n_pages, count(DISTINCT section) AS n_sections FROM hc GROUP BY ident")
def _(spark, d):
    return link.groups(_linkable(spark, d))


@query("link_counts", f"WITH {LINKED} SELECT ident, 'all' AS sense, count(DISTINCT page_id) AS n_pages, count(DISTINCT page_id) * (count(DISTINCT page_id) - 1) // 2 AS n_pairs FROM hc GROUP BY ident")
def _(spark, d):
    return link.counts(link.groups(_linkable(spark, d)))


CLASSES = ", sizes AS (SELECT section, count(*) AS n_pages FROM cp GROUP BY section) " + HEAD_TAIL.format(mass="n_pages", table="sizes", key="section")


@query("link_mix", f"WITH {LINKED} {CLASSES}, n AS (SELECT ident, count(*) FILTER (class = 'head') AS h, count(*) FILTER (class = 'tail') AS t FROM (SELECT DISTINCT ident, section, page_id FROM hc) JOIN classes USING (section) GROUP BY ident) SELECT sum(h * (h - 1) // 2)::BIGINT AS head_head, sum(t * (t - 1) // 2)::BIGINT AS tail_tail, sum(h * t)::BIGINT AS head_tail FROM n")
def _(spark, d):
    return measure.link_mix(_linkable(spark, d), sections.head_tail(_sizes(spark, d)))


@query("link_mix_idents", f"""WITH {LINKED},
occ AS (SELECT ident, count(DISTINCT page_id) AS n_occ FROM hc GROUP BY ident HAVING count(DISTINCT section) > 1)
{HEAD_TAIL.format(mass="n_occ", table="occ", key="ident")}
SELECT class, count(*) AS idents, sum(n_occ * (n_occ - 1) // 2)::BIGINT AS pairs FROM classes GROUP BY class""")
def _(spark, d):
    return measure.link_mix_idents(_linkable(spark, d))


@query("link_recall", f"""WITH {LINKED},
held AS (SELECT DISTINCT page_id, truth, ident FROM cp JOIN (SELECT page_id, ident FROM hc) USING (page_id)),
sizes AS (SELECT truth, count(*) AS n FROM cp GROUP BY truth),
linked AS (
  SELECT DISTINCT a.page_id AS page_a, b.page_id AS page_b
  FROM held a JOIN held b ON a.truth = b.truth AND a.ident = b.ident AND a.page_id < b.page_id)
SELECT *, round(found / "true", 6) AS recall
FROM (SELECT (SELECT count(*) FROM linked) AS found, (SELECT sum(n * (n - 1) // 2)::BIGINT FROM sizes) AS "true")""")
def _(spark, d):
    """All products; pages are counted by product and set of identifiers, and no page pair is built."""
    return measure.whole_recall(_linkable(spark, d), catalog.pages(spark, d).select("page_id", "truth"))


@query("link_recall_sample", f"""WITH {LINKED} {MICRO[len(CP):]},
picked AS (SELECT ident FROM seeds WHERE role = 'heldout' ORDER BY md5('pick' || ident), ident LIMIT 1000),
shown AS (SELECT DISTINCT token AS ident, page_id FROM tok WHERE token IN (SELECT ident FROM picked)),
pool AS (SELECT DISTINCT a.page_id AS page_a, b.page_id AS page_b FROM shown a JOIN shown b ON a.ident = b.ident AND a.page_id < b.page_id),
drawn AS (SELECT * FROM pool ORDER BY md5('pair' || page_a || '|' || page_b), page_a, page_b LIMIT 1500),
judged AS (
  SELECT page_a, page_b FROM drawn JOIN cp x ON page_a = x.page_id JOIN cp y ON page_b = y.page_id WHERE x.truth = y.truth),
linked AS (
  SELECT DISTINCT page_a, page_b FROM judged JOIN hc p ON p.page_id = page_a JOIN hc q ON q.page_id = page_b AND q.ident = p.ident)
SELECT *, CASE WHEN "true" > 0 THEN round(found / "true", 6) END AS recall
FROM (SELECT (SELECT count(*) FROM drawn) AS drawn, (SELECT count(*) FROM judged) AS "true", (SELECT count(*) FROM linked) AS found)""")
def _(spark, d):
    """A thousand held-out identifiers are searched, and 1,500 of the pairs of pages that show one are judged: the sample is the measure."""
    lot = lambda salt, *cols: F.md5(F.concat(F.lit(salt), F.concat_ws("|", *cols)))
    picked = _seeds(spark, d).where("role = 'heldout'").orderBy(lot("pick", "ident"), "ident").limit(1000)
    shown = explore.search(tokens.postings(_applied(spark, d)), picked)
    pool = link.pairs(shown.select(F.col("token").alias("ident"), "section", "page_id"))
    drawn = materialised(pool.orderBy(lot("pair", "page_a", "page_b"), "page_a", "page_b").limit(1500))
    truth = catalog.pages(spark, d).select("page_id", "truth")
    side = lambda c: truth.select(F.col("page_id").alias(c), F.col("truth").alias(f"t_{c}"))
    judged = drawn.join(side("page_a"), "page_a").join(side("page_b"), "page_b").where("t_page_a = t_page_b").select("page_a", "page_b")
    held = _linkable(spark, d).select("page_id", "ident").distinct()
    mine = lambda c: held.select(F.col("page_id").alias(c), "ident")
    found = judged.join(mine("page_a"), "page_a").join(mine("page_b"), ["page_b", "ident"]).select("page_a", "page_b").distinct()
    counts = drawn.agg(F.count("*").alias("drawn")).crossJoin(judged.agg(F.count("*").alias("true"))).crossJoin(found.agg(F.count("*").alias("found")))
    return counts.withColumn("recall", F.round(F.try_divide(F.col("found").cast("double"), F.col("true")), 6))


def _stages_sql(chain):
    def row(name, rows):
        return f"""
SELECT '{name}' AS stage, count(DISTINCT rule_id) AS rules, count(DISTINCT ident) AS idents, count(DISTINCT page_id) AS pages,
       (SELECT coalesce(sum(n * (n - 1) // 2), 0)::BIGINT FROM (SELECT count(DISTINCT page_id) AS n FROM {rows} GROUP BY ident)) AS pairs,
       (SELECT coalesce(sum(n * (n - 1) // 2), 0)::BIGINT FROM (
          SELECT count(DISTINCT page_id) AS n FROM {rows} JOIN (SELECT page_id, truth FROM cp) USING (page_id) GROUP BY ident, truth)) AS "right"
FROM {rows}"""

    stages = " UNION ALL ".join(row(n, t) for n, t in (("chosen", "cand"), ("believed", "kept"), ("reliable", "hc")))
    return f"WITH {chain}, stages AS ({stages}) SELECT *, CASE WHEN pairs > 0 THEN round(\"right\" / pairs, 6) END AS precision FROM stages"


def _end_to_end(spark, d, relative, **options):
    """From all regions as rules through validation, choice, the belief filter and reliable identifiers to links."""
    stages = dict(zip(("chosen", "believed", "reliable"), _believed(spark, d, relative, **options), strict=True))
    return measure.link_stages(stages, catalog.pages(spark, d, **options).select("page_id", "truth"))


_others = ", ".join(_gid(f"(k + {37 * i}) % (SELECT count(*) FROM part)") for i in range(1, 11))
#: Three in ten pages list other products; and all pages, not thinned to head and tail.
_shown = f"concat_ws(' ', p_name, p_brand, CASE WHEN (7 * k + 13 * s) % 100 >= 9 THEN {_gid('k')} END)"
CP_NOISE = CP.replace(_shown, f"CASE WHEN (31 * k + s) % 10 < 3 THEN concat_ws(' ', {_others}) ELSE {_shown} END")
CP_FULL = CP.replace(" WHERE l_partkey % (1 + l_suppkey % 20) = 0", "")
assert CP not in (CP_NOISE, CP_FULL)

query("link_end_to_end", _stages_sql(BELIEFS + PLAIN + RESOLVED))(lambda spark, d: _end_to_end(spark, d, False))
query("link_end_to_end_relative", _stages_sql(LINKED))(lambda spark, d: _end_to_end(spark, d, True))
query("link_end_to_end_noise", _stages_sql(LINKED.replace(CP, CP_NOISE)))(lambda spark, d: _end_to_end(spark, d, True, noise=True))
query("choose_ident_full", f"WITH {CHAIN.replace(CP, CP_FULL)} SELECT * FROM cand")(lambda spark, d: _choice(spark, d, full=True))


def _choice(spark, d, **options):
    words = tokens.page_frequency(catalog.nested(catalog.pages(spark, d, **options)))
    return select.choose_nested(select.validated(catalog.nested(catalog.pages(spark, d, dealt=True, **options))), words)


@query("head_only", f"WITH {CHAIN} {CLASSES} SELECT c.section, rule_id, page_id, ident, pages FROM cand c JOIN classes k ON c.section = k.section AND class = 'head'")
def _(spark, d):
    return baselines.head_only(_candidates(spark, d), sections.head_tail(_sizes(spark, d)))


def _pairwise(source, name):
    """The pairwise measures of (cluster_id, truth) rows as the one row of CTE `name`."""
    pairs = "sum(n * (n - 1) // 2)::BIGINT"
    return f"""{name}_cells AS (SELECT cluster_id, truth, count(*) AS n FROM {source} GROUP BY cluster_id, truth),
{name}_sums AS (
  SELECT (SELECT {pairs} FROM {name}_cells) AS "right",
         (SELECT {pairs} FROM (SELECT sum(n)::BIGINT AS n FROM {name}_cells GROUP BY cluster_id)) AS got,
         (SELECT {pairs} FROM (SELECT sum(n)::BIGINT AS n FROM {name}_cells GROUP BY truth)) AS "true",
         (SELECT sum(n)::BIGINT FROM {name}_cells) AS pages,
         (SELECT sum(most)::BIGINT FROM (SELECT max(n) AS most FROM {name}_cells GROUP BY cluster_id)) AS pure),
{name} AS (
  SELECT "right", got, "true", pages, CASE WHEN got > 0 THEN round("right" / got, 6) END AS precision,
         CASE WHEN "true" > 0 THEN round("right" / "true", 6) END AS recall, round(pure / pages, 6) AS purity
  FROM {name}_sums)"""


def _labels(n, left, right, name):
    """The least label of each `left` by n rounds over the edges (left, right, from CTE `name`), from its own column own."""
    out = f",\n{name}_l0 AS (SELECT DISTINCT {left}, own AS l FROM {name})"
    for i in range(1, n + 1):
        out += f""",
{name}_m{i} AS (SELECT {right}, min(l) AS l FROM {name} JOIN {name}_l{i - 1} USING ({left}) GROUP BY {right}),
{name}_l{i} AS (SELECT {left}, min(l) AS l FROM {name} JOIN {name}_m{i} USING ({right}) GROUP BY {left})"""
    return out


SENSES = """,
either AS (SELECT ident_a AS ident, ident_b AS other FROM companions UNION ALL SELECT ident_b, ident_a FROM companions),
met AS (
  SELECT b.ident, b.section, other, b.section AS own
  FROM either e JOIN basket b ON b.ident = e.ident JOIN basket o ON o.ident = e.other AND o.section = b.section)""" + _labels(12, "ident, section", "ident, other", "met") + """,
senses AS (SELECT ident, section, coalesce(l, section) AS sense FROM basket LEFT JOIN met_l12 USING (ident, section))"""


@query("senses", f"WITH {LINKED} {SENSES} SELECT * FROM senses")
def _(spark, d):
    return resolve.senses(_filtered(spark, d)[1])


_clashing = _gid("CASE WHEN k % 10 = 0 THEN k % 97 ELSE k END")
CP_CLASH = CP.replace(f"{_gid('k')} AS gid", f"{_clashing} AS gid")
CLASHES = CP_CLASH + ",\nkept AS (SELECT section, page_id, gid AS ident FROM cp)" + RESOLVED + SENSES
@query("resolve_gain", f"""WITH {CLASHES},
one AS (SELECT page_id, gid AS cluster_id, truth FROM cp),
many AS (SELECT page_id, gid || '|' || sense AS cluster_id, truth FROM cp JOIN senses ON gid = senses.ident AND cp.section = senses.section),
{_pairwise("one", "whole")}, {_pairwise("many", "split")}
SELECT *, false AS resolved FROM whole UNION ALL SELECT *, true FROM split""")
def _(spark, d):
    """Pairwise quality where identifiers clash, with senses told apart and without."""
    rows = materialised(catalog.pages(spark, d, clash=True).select("section", "page_id", F.col("gid").alias("ident"), "truth"))
    senses = materialised(resolve.senses(rows))
    truth = rows.select("page_id", "truth")
    whole = measure.pairwise(rows.select("page_id", F.col("ident").alias("cluster_id")), truth).withColumn("resolved", F.lit(False))
    split = rows.join(senses, ["ident", "section"]).select("page_id", F.concat_ws("|", "ident", "sense").alias("cluster_id"))
    return whole.unionByName(measure.pairwise(split, truth).withColumn("resolved", F.lit(True)))


PARTITION = LINKED + ",\nshows AS (SELECT DISTINCT page_id, ident, page_id AS own FROM hc)" + _labels(16, "page_id", "ident", "shows")


@query("partition", f"WITH {PARTITION} SELECT page_id, l AS cluster_id FROM shows_l16")
def _(spark, d):
    return link.partition(_linkable(spark, d))


@query("partition_quality", f"WITH {PARTITION}, part_of AS (SELECT page_id, l AS cluster_id, truth FROM shows_l16 JOIN cp USING (page_id)), {_pairwise('part_of', 'judged')} SELECT * FROM judged")
def _(spark, d):
    return measure.pairwise(link.partition(_linkable(spark, d)), catalog.pages(spark, d).select("page_id", "truth"))


# experiments: quality against keywords, noise


DRAWN = "('0x' || substr(md5('subset' || section || '|' || gid), 1, 8))::BIGINT / 4294967296.0"
MADE = ", made AS (SELECT DISTINCT share, t.section, rule_id FROM tok t JOIN kw ON t.section = kw.section AND t.token = kw.ident)"
SHARED = f"""
, shares AS (SELECT unnest([{", ".join(map(str, SHARES))}])::DOUBLE AS share),
kw AS (SELECT DISTINCT share, section, gid AS ident FROM cp, shares WHERE {DRAWN} < share){MADE}"""
#: How many wrong keywords come with the right ones, as a share of these.
NOISES = (0.0, 0.2, 0.5, 1.0)


def _noised_sql(share):
    return f"""
, shares AS (SELECT unnest([{", ".join(map(str, NOISES))}])::DOUBLE AS share),
good AS (SELECT DISTINCT section, gid AS ident FROM cp WHERE {DRAWN} < {share}),
n AS (SELECT section, count(*) AS n FROM good GROUP BY section),
wrong AS (
  SELECT section, token AS ident FROM (SELECT DISTINCT section, token FROM tok) t
  WHERE NOT EXISTS (SELECT 1 FROM good WHERE good.section = t.section AND good.ident = t.token)),
placed AS (
  SELECT w.section, w.ident, row_number() OVER (PARTITION BY w.section ORDER BY md5('noise|' || w.section || '|' || w.ident), w.ident) AS place, n
  FROM wrong w JOIN n USING (section)),
kw AS (SELECT share, section, ident FROM good, shares UNION ALL SELECT share, section, ident FROM placed, shares WHERE place <= ceil(share * n)){MADE}"""


NOISED = _noised_sql(0.2)


def _keywords(spark, d, shares=SHARES, gold=None):
    """gold: section and ident of pages, where they are at hand."""
    gold = (catalog.pages(spark, d).select("section", F.col("gid").alias("ident")) if gold is None else gold.select("section", "ident")).distinct()
    each = F.explode(F.array(*map(F.lit, shares))).alias("share")
    drawn = seeds.draw(F.concat_ws("|", "section", "ident"), "subset")
    return gold.select("section", "ident", each).where(drawn < F.col("share"))


def _noised(words, spark, d, share, gold=None, nested=False):
    """section, ident and share; nested: a row a keyword, with its shares as an array."""
    right = _keywords(spark, d, (share,), gold).select("section", "ident")
    if nested:
        return seeds.spoilt(right, words, NOISES).select("section", "ident", F.col("noises").alias("shares"))
    return seeds.corrupted(right, words, NOISES).select("section", "ident", F.col("noise").alias("share"))


def _made(words, keywords):
    """share, section, rule_id: the regions where keywords stand; with an array of shares words move no more than keywords need."""
    regions = words.select("section", "rule_id", F.col("token").alias("ident"))
    if "shares" in keywords.columns:
        return regions.join(keywords.hint("shuffle_hash"), ["section", "ident"]).select(F.explode("shares").alias("share"), "section", "rule_id").distinct()
    return regions.join(keywords, ["section", "ident"]).select("share", "section", "rule_id").distinct()


def _mean_rules(made):
    return made.groupBy("share").agg(F.round(F.count("*") / F.count_distinct("section"), 6).alias("rules"))


def _chosen_rules(spark, d, validated, noise):
    applied = _applied(spark, d)
    words = tokens.exploded(applied)
    made = _made(words, _noised(words, spark, d, 0.2) if noise else _keywords(spark, d))
    if validated:
        made = made.join(rules.validate(applied).select("rule_id"), "rule_id", "left_semi")
    return applied, words, made


def _extraction(spark, d, validated, noise=False):
    applied, _, made = _chosen_rules(spark, d, validated, noise)
    texts = applied.where("text is not null")
    got = texts.join(made.select("share", "rule_id"), "rule_id").select("share", "section", F.col("text").alias("value"))
    each = F.explode(F.array(*map(F.lit, NOISES if noise else SHARES))).alias("share")
    gold = texts.where(F.col("region").isin(*catalog.GOLDEN)).select("section", F.col("text").alias("value"), each)
    out = measure.macro(measure.value_prf(got, gold, ["share", "section"]), "share")
    return out.join(_mean_rules(made), "share").withColumnRenamed("share", "noise") if noise else out


def _selection(spark, d, validated, noise=False):
    """Precision and recall of the tokens chosen in the rules' regions."""
    _, words, made = _chosen_rules(spark, d, validated, noise)
    chosen = select.choose(words, tokens.document_frequency(words)).join(made.select("share", "rule_id"), "rule_id")
    out = measure.graded(chosen, catalog.pages(spark, d).select("page_id", F.col("gid").alias("ident")), ["share"])
    return out.withColumnRenamed("share", "noise") if noise else out


def _chosen_sql(validated, knobs):
    only = " WHERE rule_id IN (SELECT rule_id FROM valid)" if validated else ""
    return f"WITH {AP} {TESTED} {TOK} {knobs}, picked AS (SELECT * FROM made{only})"


def _extraction_sql(validated, noise=False):
    rest = f"""{_chosen_sql(validated, NOISED if noise else SHARED)},
    got AS (SELECT DISTINCT share, a.section, text AS value FROM ap a JOIN picked USING (rule_id) WHERE text IS NOT NULL),
    gold AS (SELECT DISTINCT share, section, text AS value FROM ap, shares WHERE text IS NOT NULL AND region IN ('headline', 'spec')),
    sides AS (
      SELECT share, section, value, max(a) AS a, max(b) AS b
      FROM (SELECT share, section, value, 1 AS a, 0 AS b FROM got UNION ALL SELECT share, section, value, 0, 1 FROM gold) GROUP BY ALL),
    prf AS (
      SELECT share, section, count(*) FILTER (a = 1 AND b = 1) AS common, count(*) FILTER (a = 1) AS got, count(*) FILTER (b = 1) AS gold
      FROM sides GROUP BY share, section),
    macro AS (
      SELECT share, round(avg(CASE WHEN got > 0 THEN common / got END), 6) AS precision, round(avg(CASE WHEN gold > 0 THEN common / gold END), 6) AS recall,
             count(*) AS groups
      FROM prf GROUP BY share)"""
    if not noise:
        return rest + " SELECT * FROM macro"
    return rest + """ SELECT share AS noise, precision, recall, groups, rules
    FROM macro JOIN (SELECT share, round(count(*) / count(DISTINCT section), 6) AS rules FROM picked GROUP BY share) USING (share)"""


def _selection_sql(validated, noise=False):
    return f"""{_chosen_sql(validated, NOISED if noise else SHARED)},
    every AS (SELECT rule_id, page_id, token AS ident FROM tok JOIN df USING (token) QUALIFY row_number() OVER (PARTITION BY rule_id, page_id ORDER BY pages, token) = 1),
    found AS (SELECT DISTINCT share, page_id, ident FROM every JOIN picked USING (rule_id)),
    graded AS (
      SELECT share, count(*) FILTER (ident = gid) AS "right", count(*) AS found, (SELECT count(*) FROM cp) AS "true"
      FROM found JOIN cp USING (page_id) GROUP BY share)
    SELECT share{" AS noise" if noise else ""}, "right", found, "true", round("right" / found, 6) AS precision, round("right" / "true", 6) AS recall FROM graded"""


for _arm, _on in (("on", True), ("off", False)):
    query(f"extract_quality_{_arm}", _extraction_sql(_on))(lambda spark, d, v=_on: _extraction(spark, d, v))
    query(f"select_quality_{_arm}", _selection_sql(_on))(lambda spark, d, v=_on: _selection(spark, d, v))
    query(f"noise_quality_{_arm}", _extraction_sql(_on, True))(lambda spark, d, v=_on: _extraction(spark, d, v, True))
    query(f"noise_selection_{_arm}", _selection_sql(_on, True))(lambda spark, d, v=_on: _selection(spark, d, v, True))


@query("select_quality", f"WITH {CHAIN} SELECT *, round(\"right\" / found, 6) AS precision, round(\"right\" / \"true\", 6) AS recall FROM (SELECT (SELECT count(*) FROM (SELECT DISTINCT page_id, ident FROM cand) c JOIN cp ON c.page_id = cp.page_id AND ident = gid) AS \"right\", (SELECT count(*) FROM (SELECT DISTINCT page_id, ident FROM cand)) AS found, (SELECT count(*) FROM cp) AS \"true\")")
def _(spark, d):
    return measure.ident_prf(_candidates(spark, d), catalog.pages(spark, d).select("page_id", F.col("gid").alias("ident")))


@query("noise_keywords", f"""WITH {AP} {TOK}, kw AS (SELECT DISTINCT section, gid AS ident FROM cp WHERE {DRAWN} < 0.2), n AS (SELECT section, count(*) AS n FROM kw GROUP BY section),
wrong AS (SELECT section, token AS ident FROM (SELECT DISTINCT section, token FROM tok) t WHERE NOT EXISTS (SELECT 1 FROM kw WHERE kw.section = t.section AND kw.ident = t.token)),
placed AS (SELECT w.section, w.ident, row_number() OVER (PARTITION BY w.section ORDER BY md5('noise|' || w.section || '|' || w.ident), w.ident) AS place, n FROM wrong w JOIN n USING (section))
SELECT section, ident, true AS "right" FROM kw UNION ALL SELECT section, ident, false FROM placed WHERE place <= ceil(0.5 * n)""")
def _(spark, d):
    return seeds.corrupt(_keywords(spark, d, (0.2,)).select("section", "ident"), _tokens(spark, d), 0.5)


@query("noise_rules", f"""WITH {AP} {TESTED} {TOK} {NOISED},
mean AS (
  SELECT share, count(*) / count(DISTINCT section) AS rules_off,
         count(*) FILTER (good) / count(DISTINCT section) FILTER (good) AS rules_on
  FROM (SELECT share, section, rule_id IN (SELECT rule_id FROM valid) AS good FROM made) GROUP BY share)
SELECT share AS noise, round(rules_off, 6) AS rules_off, round(rules_on, 6) AS rules_on FROM mean""")
def _(spark, d):
    """Mean number of rules a section, with and without validation, as keywords are spoilt."""
    off, on = (_mean_rules(_chosen_rules(spark, d, v, True)[2]) for v in (False, True))
    return off.withColumnRenamed("rules", "rules_off").join(on.withColumnRenamed("rules", "rules_on"), "share").withColumnRenamed("share", "noise")


FILTERED = AP + TESTED + TOK + _noised_sql(0.25) + """,
btok AS (SELECT * FROM tok WHERE rule_id IN (SELECT rule_id FROM valid)),
bcand AS (
  SELECT rule_id, page_id, section, token AS ident, pages FROM btok JOIN df USING (token)
  QUALIFY row_number() OVER (PARTITION BY rule_id, page_id ORDER BY pages, token) = 1),
vtok AS (
  SELECT share || '|' || b.section AS section, share || '|' || rule_id AS rule_id, page_id, share || '|' || token AS token
  FROM btok b JOIN (SELECT share, rule_id FROM made) USING (rule_id)),
cand AS (
  SELECT share || '|' || b.section AS section, share || '|' || rule_id AS rule_id, page_id, share || '|' || ident AS ident, pages
  FROM bcand b JOIN (SELECT share, rule_id FROM made) USING (rule_id))""" + EDGES + """,
edges AS (SELECT *, 1.0::DOUBLE / (1 + lost + reused) AS w FROM flags)""" + _unrolled(5, "max", "PARTITION BY split_part(ident, '|', 1)", "PARTITION BY split_part(rule_id, '|', 1)") + """,
rare AS (SELECT split_part(ident, '|', 1) AS g, ident, min(pages) AS pages FROM cand GROUP BY ident),
cuts AS (
  SELECT g, pages
  FROM (SELECT g, pages, sum(n) OVER (PARTITION BY g ORDER BY pages) - n AS before, sum(n) OVER (PARTITION BY g) AS total
        FROM (SELECT g, pages, count(*) AS n FROM rare GROUP BY g, pages))
  WHERE before < 0.5 * total),
ways AS (
  SELECT 'none' AS filter, page_id, ident FROM cand
  UNION SELECT 'rarity', page_id, ident FROM cand WHERE ident IN (SELECT ident FROM rare JOIN cuts USING (g, pages))
  UNION SELECT 'beliefs', page_id, ident FROM cand
    WHERE ident IN (SELECT ident FROM i5 WHERE b > 0.5) AND rule_id IN (SELECT rule_id FROM r5 WHERE b > 0.5)
  UNION SELECT 'section_relative', page_id, ident FROM cand WHERE rule_id IN (
    SELECT rule_id FROM (SELECT rule_id, b, max(b) OVER (PARTITION BY split_part(rule_id, '#', 1)) AS best FROM r5) WHERE b > 0.5 * best))"""


@query("filter_quality", f"""WITH {FILTERED},
graded AS (
  SELECT split_part(ident, '|', 1)::DOUBLE AS noise, filter, count(*) FILTER (split_part(ident, '|', 2) = gid) AS "right", count(*) AS found,
         (SELECT count(*) FROM cp) AS "true"
  FROM ways JOIN cp USING (page_id) GROUP BY 1, 2)
SELECT *, round("right" / found, 6) AS precision, round("right" / "true", 6) AS recall FROM graded""")
def _(spark, d):
    """Identifiers kept by rarity alone, by beliefs with one threshold and by section-relative ones, at each share of wrong keywords.

    The graphs of all shares are reinforced at once: a rule has bits for the
    graphs that it is in.  Sections' pages are dealt to tasks as keys or as a
    row each; what is learnt within a section moves no further row.
    """
    n = len(NOISES)
    every = stored(catalog.nested(catalog.pages(spark, d, dealt=True), keep=("gid",)))
    gold = stored(every.select("section", "page_id", F.col("gid").alias("ident")))
    pages = every.drop("gid").repartition("section")
    valid = stored(select.validated(pages))
    words = tokens.exploded(catalog.unnested(pages))
    made = _made(words, _noised(words, spark, d, 0.25, gold.repartition("section"), nested=True))
    graph = trust.bits([F.col("share") == x for x in NOISES])
    rules_of = trust.numbered_rules(made.groupBy("section", "rule_id").agg(F.bit_or(graph).alias("graphs")))
    chosen = select.choose_nested(valid, tokens.page_frequency(every)).repartition("section")
    candidates = stored(chosen.join(rules_of.select("section", "rule_id", "rule", "graphs").repartition("section").hint("shuffle_hash"), ["section", "rule_id"]))
    forget(every)
    idents = trust.numbered_idents(candidates)
    kept = tokens.exploded(catalog.unnested(valid.repartition("section")))
    edges = trust.edges(candidates.repartition("section"), kept, graphs=(rules_of, idents, n))
    forget(valid)
    by_ident, by_rule, _ = trust.reinforce(edges, eps=0.0, max_rounds=5, graphs=n)
    forget(edges)
    believed = lambda: trust.bits([F.col(f"b{g}") > 0.5 for g in range(n)])
    each = F.explode(F.filter(F.array(*(F.lit(1 << g) for g in range(n))), lambda b: F.col("graphs").bitwiseAND(b) != 0)).alias("graph")
    rare = select.by_rarity(idents.select("ident", "pages", each), top_share=0.5, by=("graph",)).groupBy("ident").agg(F.bit_or("graph").alias("rare"))
    of_ident = idents.join(by_ident.select(F.col("key").alias("node"), believed().alias("sure")), "node", "left").join(rare, "ident", "left").select("ident", "sure", "rare")
    of_rule = trust.keep_relative(by_rule, rules_of, graphs=n).join(by_rule.select(F.col("key").alias("rule"), believed().alias("vouched")), "rule")
    rows = candidates.select("rule", "page_id", "ident", "graphs").join(of_rule.hint("shuffle_hash"), "rule").join(of_ident.hint("shuffle_hash"), "ident")
    part = lambda c: F.coalesce(c, F.lit(0)).bitwiseAND(F.col("graphs"))
    ways = {"none": F.col("graphs"), "rarity": part(F.col("rare")), "beliefs": part(F.col("sure").bitwiseAND(F.col("vouched"))), "section_relative": part(F.col("kept"))}
    mask = F.lit(0)
    for i, way in enumerate(ways.values()):
        mask = mask + F.shiftleft(way, n * i)
    return stored(measure.graded(rows.select("page_id", "ident", mask.alias("sets")), gold, ["noise", "filter"], [{"noise": x, "filter": w} for w in ways for x in NOISES]))


@query("rarity_filter", f"WITH {CHAIN} SELECT ident, min(pages) AS pages FROM cand GROUP BY ident HAVING min(pages) <= 10")
def _(spark, d):
    return select.by_rarity(_candidates(spark, d), max_pages=10)


def _per_page_sql(source):
    return f", per AS (SELECT page_id, count(DISTINCT rule_id) AS n_rules FROM {source} GROUP BY page_id) SELECT n_rules, count(*) AS n_page_ids, (SELECT quantile_cont(n_rules, 0.5) FROM per)::DOUBLE AS median FROM per GROUP BY n_rules"


@query("rules_per_page_before", f"WITH {CHAIN} {_per_page_sql('cand')}")
def _(spark, d):
    """Regions of validated rules on each page."""
    return measure.spread(_candidates(spark, d), "page_id")


@query("rules_per_page_after", f"WITH {BELIEFS} {PLAIN} {_per_page_sql('kept')}")
def _(spark, d):
    """Those left by the belief filter with its thresholds."""
    return measure.spread(_filtered(spark, d, False)[1], "page_id")


@query("rules_per_page_after_relative", f"WITH {BELIEFS} {RELATIVE} {_per_page_sql('kept')}")
def _(spark, d):
    return measure.spread(_filtered(spark, d)[1], "page_id")


@query("rules_per_section", f"WITH {CHAIN}, per AS (SELECT section, count(DISTINCT rule_id) AS n_rules FROM cand GROUP BY section) SELECT n_rules, count(*) AS n_sections, (SELECT quantile_cont(n_rules, 0.5) FROM per)::DOUBLE AS median FROM per GROUP BY n_rules")
def _(spark, d):
    return measure.spread(_candidates(spark, d), "section")


def _survivors_sql(cut):
    few = "(SELECT count(*) FROM (SELECT page_id FROM {0} GROUP BY page_id HAVING count(DISTINCT rule_id) <= 3))"
    stages = (f"SELECT '{n}' AS stage, count(DISTINCT rule_id) AS rules, count(DISTINCT ident) AS idents, {few.format(t)} AS pages_up_to_3 FROM {t}" for n, t in (("before", "cand"), ("after", "kept")))
    return f"WITH {BELIEFS} {cut} " + " UNION ALL ".join(stages)


query("filter_survivors", _survivors_sql(PLAIN))(lambda spark, d: measure.survivors(*_filtered(spark, d, False)))
query("filter_survivors_relative", _survivors_sql(RELATIVE))(lambda spark, d: measure.survivors(*_filtered(spark, d)))


# measures over the chosen identifiers


@query("section_coverage", f"WITH {CHAIN} SELECT *, round(covered / sections, 6) AS share FROM (SELECT (SELECT count(DISTINCT section) FROM cand) AS covered, (SELECT count(DISTINCT section) FROM cp) AS sections)")
def _(spark, d):
    return measure.section_coverage(_candidates(spark, d), _sizes(spark, d))


@query("ident_recall", f"WITH {SEEDED} SELECT *, CASE WHEN heldout > 0 THEN round(found / heldout, 6) END AS recall FROM (SELECT (SELECT count(*) FROM seeds WHERE role = 'heldout' AND ident IN (SELECT ident FROM cand)) AS found, (SELECT count(*) FROM seeds WHERE role = 'heldout') AS heldout)")
def _(spark, d):
    return measure.ident_recall(_candidates(spark, d), _seeds(spark, d).where("role = 'heldout'").select("ident"))


@query("ident_density", f"WITH {CHAIN} SELECT count(DISTINCT ident) AS idents, count(*) AS occurrences, count(DISTINCT page_id) AS pages, round(count(*) / count(DISTINCT page_id), 6) AS per_page FROM (SELECT DISTINCT page_id, ident FROM cand)")
def _(spark, d):
    return measure.ident_density(_candidates(spark, d))


@query("region_tokens", f"WITH {AP} {TOK} SELECT rule_id, round(avg(n), 6) AS mean_tokens, count(*) AS pages FROM (SELECT rule_id, page_id, count(*) AS n FROM tok GROUP BY rule_id, page_id) GROUP BY rule_id")
def _(spark, d):
    return measure.region_tokens(_tokens(spark, d))


@query("in_text_share", f"WITH {CHAIN} SELECT count(*) FILTER (n >= 4) AS in_text, count(*) AS chosen, round(count(*) FILTER (n >= 4) / count(*), 6) AS share FROM cand JOIN (SELECT rule_id, page_id, count(*) AS n FROM vtok GROUP BY rule_id, page_id) USING (rule_id, page_id)")
def _(spark, d):
    return measure.in_text_share(_candidates(spark, d), _kept_tokens(spark, d), 4)


@query("id_presence", f"WITH {AP} {TOK} SELECT count(DISTINCT t.page_id) AS with_ident, (SELECT count(*) FROM cp) AS pages, round(count(DISTINCT t.page_id) / (SELECT count(*) FROM cp), 6) AS share FROM tok t JOIN cp ON t.page_id = cp.page_id AND token = gid WHERE rule_id LIKE '%#headline'")
def _(spark, d):
    cp = catalog.pages(spark, d)
    held = tokens.split(F.col("headline"))
    return cp.agg(F.sum(F.array_contains(held, F.col("gid")).cast("long")).alias("with_ident"), F.count("*").alias("pages")).withColumn("share", F.round(F.col("with_ident") / F.col("pages"), 6))


@query("noisy_pages", f"""WITH {CP_NOISE},
seen AS (SELECT list_contains({SPLIT.format("headline")}, gid) AS has, (31 * (page_id % 1000000000) + site) % 10 < 3 AS noisy FROM cp)
SELECT *, round(with_ident / pages, 6) AS ident_share, round(noisy / pages, 6) AS noisy_share
FROM (SELECT count(*) FILTER (has) AS with_ident, count(*) FILTER (noisy) AS noisy, count(*) AS pages FROM seen)""")
def _(spark, d):
    """Pages that list other products, and those that show their own identifier."""
    cp = catalog.pages(spark, d, noise=True)
    has = F.array_contains(tokens.split(F.col("headline")), F.col("gid"))
    return measure.presence(cp, has, (31 * F.col("truth") + F.col("site")) % 10 < 3)


# attributes and shapes


SPELLED = "unnest([{'attr': 'brand', 'value': p_brand}, {'attr': 'type' || sp, 'value': p_type}, {'attr': 'size' || sp, 'value': p_size::VARCHAR}, {'attr': 'name' || sp, 'value': p_name}], recursive := true)"
ATTRS = CP + f", att AS (SELECT section, page_id, {SPELLED} FROM (SELECT *, CASE WHEN site % 3 = 0 THEN '' ELSE '_' || site % 7 END AS sp FROM cp))"


def _attrs(spark, d):
    return catalog.attributes(catalog.pages(spark, d))


@query("attr_spread", f"WITH {ATTRS} SELECT attr, count(DISTINCT section) AS n_sections, round(count(DISTINCT section) / (SELECT count(DISTINCT section) FROM cp), 6) AS share FROM att GROUP BY attr")
def _(spark, d):
    rows = _attrs(spark, d).select("section", F.explode(F.map_keys("attrs")).alias("attr"))
    total = rows.agg(F.count_distinct("section").alias("total"))
    return rows.groupBy("attr").agg(F.count_distinct("section").alias("n_sections")).crossJoin(F.broadcast(total)).select("attr", "n_sections", F.round(F.col("n_sections") / F.col("total"), 6).alias("share"))


@query("attr_pair_spread", f"WITH {ATTRS}, sa AS (SELECT DISTINCT section, attr FROM att) SELECT a.attr AS attr_a, b.attr AS attr_b, count(*) AS n_sections FROM sa a JOIN sa b ON a.section = b.section AND a.attr < b.attr GROUP BY 1, 2")
def _(spark, d):
    rows = _attrs(spark, d).select("section", F.explode(F.map_keys("attrs")).alias("ident")).distinct()
    return resolve.companions(rows, 1).withColumnsRenamed({"ident_a": "attr_a", "ident_b": "attr_b"})


@query("attr_match_cost", f"WITH {ATTRS} SELECT attr, sum(n * (n - 1) // 2)::BIGINT AS pairs, count(*) AS values FROM (SELECT attr, value, count(*) AS n FROM att GROUP BY attr, value) GROUP BY attr")
def _(spark, d):
    return baselines.attr_match_cost(_attrs(spark, d))


@query("attr_match", f"""WITH {ATTRS},
sets AS (
  SELECT page_id, section, string_agg(attr || chr(31) || value, chr(30) ORDER BY attr) AS held FROM att GROUP BY page_id, section HAVING count(value) = 4),
classes AS (SELECT held, min(page_id) AS page_a FROM sets GROUP BY held),
sizes AS (
  SELECT held, sum(n)::BIGINT AS n_pages, sum(n * (n - 1) // 2)::BIGINT AS inside
  FROM (SELECT held, section, count(*) AS n FROM sets GROUP BY 1, 2) GROUP BY held)
SELECT page_a, page_id AS page_b, section, n_pages, n_pages * (n_pages - 1) // 2 - inside AS n_pairs
FROM sets JOIN classes USING (held) JOIN sizes USING (held)""")
def _(spark, d):
    """All pages: those that agree on all four attributes are a class, linked through its first page; pairs across sections are counted."""
    return baselines.attr_classes(_attrs(spark, d), 4)


SHAPE = "regexp_replace(regexp_replace({0}, '\\p{{L}}', 'A', 'g'), '\\p{{N}}', '9', 'g')"


@query("id_shapes", f"WITH {AP} {TOK} SELECT {SHAPE.format('token')} AS shape, count(*) AS n FROM (SELECT DISTINCT token FROM tok) WHERE {SHAPE.format('token')} LIKE '%9%' GROUP BY 1")
def _(spark, d):
    rows = _tokens(spark, d).select("token").distinct().select(tokens.shape(F.col("token")).alias("shape"))
    return rows.where(F.col("shape").contains("9")).groupBy("shape").agg(F.count("*").alias("n"))


@query("id_shapes_documents", f"WITH w AS (SELECT DISTINCT doc_id, unnest(list_filter(string_split_regex(text, '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '')) AS token FROM documents) SELECT {SHAPE.format('token')} AS shape, count(*) AS n FROM w WHERE {SHAPE.format('token')} LIKE '%9%' GROUP BY 1")
def _(spark, d):
    words = table(spark, d, "documents", ["doc_id", "text"]).select("doc_id", F.explode(F.array_distinct(tokens.split(F.col("text")))).alias("token"))
    return words.select(tokens.shape(F.col("token")).alias("shape")).where(F.col("shape").contains("9")).groupBy("shape").agg(F.count("*").alias("n"))


@query("shape_filter", f"WITH {AP} {TOK}, sh AS (SELECT DISTINCT token, {SHAPE.format('token')} AS shape FROM tok WHERE {SHAPE.format('token')} LIKE '%9%'), top AS (SELECT shape FROM sh GROUP BY shape ORDER BY count(*) DESC, shape LIMIT 3) SELECT token, shape FROM sh WHERE shape IN (SELECT shape FROM top)")
def _(spark, d):
    return baselines.shape_filter(_tokens(spark, d), 3)


# raw pages


def _raw(spark, d):
    return sections.assign(table(spark, d, "pages", ["page_id", "url", "html"]))


@query("leaves_sql", f"WITH {RP} " + " UNION ALL ".join(f"SELECT page_id, section, '{name}' AS region, i - 1 AS place, found[i] AS text FROM (SELECT page_id, section, regexp_extract_all(html, '{pattern.replace(chr(92) + chr(34), chr(34))}', 1) AS found FROM rp), range(1, 10000) t(i) WHERE i <= len(found)" for name, pattern in dom.SQL_REGIONS))
def _(spark, d):
    return dom.leaves_sql(_raw(spark, d)).withColumn("place", F.col("place").cast("long"))


@query("mirror_links", f"WITH {RP}, h AS (SELECT DISTINCT section, regexp_extract(html, '(?s)<h1>(.*?)</h1>', 1) AS heading FROM rp) SELECT a.section AS section_a, b.section AS section_b, count(*) AS shared FROM h a JOIN h b ON a.heading = b.heading AND a.section < b.section GROUP BY 1, 2")
def _(spark, d):
    rows = _raw(spark, d).select("section", F.regexp_extract("html", r"(?s)<h1>(.*?)</h1>", 1).alias("heading")).distinct()
    pairs = resolve.companions(rows.select(F.col("heading").alias("section"), F.col("section").alias("ident")), 1)
    return pairs.withColumnsRenamed({"ident_a": "section_a", "ident_b": "section_b", "n_sections": "shared"})


@query("dom_leaves")
def _(spark, d):
    return dom.leaves(_raw(spark, d)).select("section", "page_id", "leaf_id", "text", F.size("trail").alias("depth"))


def _learner(spark, d, **options):
    return explore.Learner(stored(catalog.rendered(catalog.pages(spark, d))), **options)


def _hit_leaves(spark, d):
    """The seeds' hits on rendered pages, and the pages' leaves."""
    leaves = materialised(dom.leaves(catalog.rendered(catalog.pages(spark, d))))
    words = leaves.select("section", "page_id", "leaf_id", F.explode(tokens.split(F.col("text"))).alias("token"))
    return explore.search(words, _seeds(spark, d)), leaves


for _name, _options in (("rules_generated", {}), ("rules_generated_strict", {"unique_share": 0.95}), ("rules_generated_rootless", {"unique_share": 0.95, "fallback": None})):
    query(_name)(lambda spark, d, o=_options: rules.generate(*_hit_leaves(spark, d), **o))


@query("rules_generated_grouped")
def _(spark, d):
    return rules.generate_grouped(*_hit_leaves(spark, d))


for _name, _multi in (("rules_applied", "null"), ("rules_applied_first", "first")):

    @query(_name)
    def _(spark, d, multi=_multi):
        hits, leaves = _hit_leaves(spark, d)
        return _rounded(rules.tested(rules.apply(rules.generate(hits, leaves), leaves, multi)))


def _history(spark, d, relative):
    """Rounds until nothing is left to find; keywords and pages of a round are shares of all pages."""
    learner = _learner(spark, d, relative=relative)
    total = learner.sizes.agg(F.sum("n_pages")).first()[0]
    policy = explore.EvidenceFirst(k=max(10, total // 5), min_hits=5)
    _, history = explore.run(learner, _seeds(spark, d).where("role = 'seed'"), policy, budget=max(100, total // 3), max_rounds=60, whole=True)
    return measure.page_cost(spark, history)


query("explore_history")(lambda spark, d: _history(spark, d, False))
query("explore_history_relative")(lambda spark, d: _history(spark, d, True))


@query("link_explored")
def _(spark, d):
    """Links at the end of an exploration from rendered pages, by reliable identifiers."""
    learner = _learner(spark, d, relative=True)
    total = learner.sizes.agg(F.sum("n_pages")).first()[0]
    policy = explore.EvidenceFirst(k=max(10, total // 5), min_hits=5)
    kept, _ = explore.run(learner, _seeds(spark, d).where("role = 'seed'"), policy, budget=max(100, total // 3), max_rounds=60, whole=True)
    kept = stored(kept)
    reliable = resolve.reliable(resolve.companions(kept))
    stages = {"believed": kept, "reliable": kept.join(reliable.select("ident"), "ident", "left_semi")}
    return measure.link_stages(stages, catalog.pages(spark, d).select("page_id", "truth"))


class _Replay:
    """What replays of several policies share."""

    def __init__(self, spark, d):
        every = stored(catalog.nested(catalog.pages(spark, d, dealt=True), keep=("gid", "site")))
        frequency = stored(tokens.page_frequency(every))
        candidates, kept = _filtered(spark, d, every=every, frequency=frequency)
        self.candidates = stored(kept.select("section", "page_id", "ident").distinct())
        forget(candidates, kept)
        self.sizes = stored(sections.sizes(every))
        self.seeds = stored(_seeds(spark, d, every).where("role = 'seed'"))
        # nothing else is ever a keyword
        asked = self.candidates.select("ident").union(self.seeds.select("ident")).distinct().withColumnRenamed("ident", "token")
        asked = stored(asked.join(frequency.hint("shuffle_hash"), "token"))
        common = [r["token"] for r in frequency.where(F.length("token") <= 64).orderBy(F.desc("pages"), "token").limit(select.COMMON).collect()]
        never = set(common) - {r["token"] for r in asked.where(F.col("token").isin(common)).collect()}
        self.index = explore.Index(tokens.page_words(every, never).select("token", "section", "page_id"), asked)
        forget(every, frequency, asked)
        self.words = self.index.rows()
        self.first = stored(explore.search(self.index, self.seeds).select("section", "page_id"))
        self.total = self.sizes.agg(F.sum("n_pages")).first()[0]
        self.classes = sections.head_tail(self.sizes)

    def run(self, policy, budget, rounds=100, whole=True):
        return stored(explore.replay(self.index, self.candidates, self.sizes, self.seeds, policy, budget, rounds, whole, self.first)[0])


def _policies(k):
    by_share = explore.EvidenceFirst(k=k, min_hits=5, name="evidence_first_share", order="share")
    return explore.EvidenceFirst(k=k, min_hits=5), by_share, explore.UniformRandom(k=k)


@query("policy_rounds")
def _(spark, d):
    """What the policies find, round by round until nothing is left to find, under the same bound of pages, by head and tail."""
    replay, out = _Replay(spark, d), None
    for policy in _policies(max(10, replay.total // 19)):
        found = replay.run(policy, max(50, replay.total // 8))
        curve = stored(measure.class_curves(found, replay.classes).withColumn("policy", F.lit(policy.name)))
        forget(found)
        out = curve if out is None else out.unionByName(curve)
    return out


@query("policy_agreement")
def _(spark, d):
    """Whether the policies end with the same identifiers, and the rounds each takes to 99 in 100 of its identifiers and sections."""
    replay, out, first = _Replay(spark, d), None, None
    for policy in _policies(max(10, replay.total // 19)):
        found = replay.run(policy, max(50, replay.total // 8))
        first = found if first is None else first
        to = [measure.rounds_to(measure.discovery_curve(found, key)).select(F.col("round").alias(f"rounds_to_{key}s")) for key in ("ident", "section")]
        row = measure.agreement(first, found).crossJoin(to[0]).crossJoin(to[1]).withColumn("policy", F.lit(policy.name))
        out = row if out is None else out.unionByName(row)
    return out


#: Bounds of the small-budget experiment, as shares of the main bound.
BOUNDS = (0.001, 0.005, 0.01, 0.1)


@query("policy_budget_sweep")
def _(spark, d):
    """Sections and identifiers found in the first six rounds as the bound shrinks."""
    replay, out = _Replay(spark, d), None
    main = max(50, replay.total // 8)
    for share in BOUNDS:
        for policy in _policies(max(10, replay.total // 19))[::2]:
            found = replay.run(policy, max(1, int(main * share)), 6, False)
            row = found.agg(F.count_distinct("section").alias("sections"), F.count_distinct("ident").alias("idents"))
            row = stored(row.select(F.lit(policy.name).alias("policy"), F.lit(share).alias("bound"), "sections", "idents"))
            forget(found)
            out = row if out is None else out.unionByName(row)
    return out


# the linkage tables under SQL

VIEWS = ("page_leaves", "rules", "candidates", "trust_edges", "idents", "links")


def views(spark, d):
    """Temporary views: page_leaves, rules (validated), candidates, trust_edges, idents (believed and reliable) and links."""
    applied = materialised(_applied(spark, d))
    valid = rules.validate(applied)
    words = materialised(tokens.exploded(rules.of(valid, applied)))
    candidates = materialised(select.choose(words, tokens.document_frequency(tokens.exploded(applied))))
    held = _linkable(spark, d)
    frames = (dom.leaves(_raw(spark, d)), valid, candidates, trust.edges(candidates, words), resolve.kind(held), held.select("ident", "section", "page_id").distinct())
    for name, frame in zip(VIEWS, frames, strict=True):
        frame.createOrReplaceTempView(name)


@query("sql_links", f"""WITH {LINKED}
SELECT c.section, count(DISTINCT c.rule_id) AS rules, count(DISTINCT h.page_id) AS linked_pages, count(DISTINCT h.ident) AS linked_idents
FROM cand c LEFT JOIN hc h ON c.section = h.section AND c.page_id = h.page_id AND c.ident = h.ident GROUP BY c.section""")
def _(spark, d):
    views(spark, d)
    return spark.sql("""
        SELECT c.section, count(DISTINCT c.rule_id) AS rules, count(DISTINCT l.page_id) AS linked_pages, count(DISTINCT l.ident) AS linked_idents
        FROM candidates c JOIN rules r ON c.rule_id = r.rule_id
        LEFT JOIN links l ON c.section = l.section AND c.page_id = l.page_id AND c.ident = l.ident
        GROUP BY c.section""")
