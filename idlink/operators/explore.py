"""Rounds of exploration: search by keywords, admit sections, learn identifiers, choose the next keywords."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from idlink.operators import dom, rules, select, tokens, trust
from idlink.plans.state import dealt, forget, stored


Provider = Callable[[DataFrame], DataFrame]


def search(provider: DataFrame | Provider, keywords: DataFrame) -> DataFrame:
    """Where the keywords (ident) are found: by an inverted index, a table with column token, or by any other provider.

    A provider takes the keywords and gives (token, section, page_id) rows,
    such as those of a search service.
    """
    if callable(provider) and not isinstance(provider, DataFrame):
        return provider(keywords)
    return provider.join(keywords.select(F.col("ident").alias("token")).distinct(), "token", "left_semi")


#: Pages of a token that one row of an index holds.
ROW = 100_000


class Index:
    """An inverted index as a provider: a token's pages are a row, or several of some ROW pages each, dealt by token once.

    words: token, section, page_id, once each; asked: the tokens that may ever
    be asked for, with the number of their pages.  A search reads the rows where
    they lie, and opens those of its keywords alone.
    """

    def __init__(self, words: DataFrame, asked: DataFrame):
        parts = F.greatest(F.lit(1), F.ceil(F.col("pages") / ROW)).alias("parts")
        met = words.join(asked.select("token", parts).hint("shuffle_hash"), "token")
        part = F.pmod(F.xxhash64("page_id"), F.col("parts")).alias("part")
        held = met.select("token", part, "section", "page_id").groupBy("token", "part").agg(F.collect_list(F.struct("section", "page_id")).alias("held"))
        columns = (F.transform("held", lambda x: x[c]).alias(f"{c}s") for c in ("section", "page_id"))
        self.table = dealt(held.select("token", *columns))

    def rows(self, table: DataFrame | None = None) -> DataFrame:
        table = self.table if table is None else table
        each = table.select("token", F.explode(F.arrays_zip("sections", "page_ids")).alias("x"))
        return each.select("token", F.col("x.sections").alias("section"), F.col("x.page_ids").alias("page_id"))

    def __call__(self, keywords: DataFrame) -> DataFrame:
        return self.rows(self.table.join(keywords.select(F.col("ident").alias("token")).distinct(), "token", "left_semi"))


def matches(hits: DataFrame) -> DataFrame:
    """section and the number of its pages with a keyword."""
    return hits.groupBy("section").agg(F.count_distinct("page_id").alias("hits"))


def gate(matches: DataFrame, sizes: DataFrame, min_hits: int = 100, min_share: float = 0.10) -> DataFrame:
    """Sections with enough matching pages, by number or by share."""
    return matches.join(sizes, "section").where((F.col("hits") >= min_hits) | (F.col("hits") >= min_share * F.col("n_pages")))


def bound(admitted: DataFrame, budget: int, order: list[Column]) -> DataFrame:
    """The first sections, in order, whose pages together stay within the budget; the first one in any case.

    Each has a page at least, so that no more than `budget` sections are in
    question, and the running sum is over these alone.
    """
    admitted = admitted.orderBy(*order, "section").limit(max(1, budget))
    running = F.sum("n_pages").over(W.orderBy(*order, "section").rowsBetween(W.unboundedPreceding, W.currentRow))
    return admitted.withColumn("cost", running).where((F.col("cost") <= budget) | (F.col("cost") == F.col("n_pages")))


def popularity(candidates: DataFrame, by: str = "sections") -> DataFrame:
    """Identifiers by the number of sections that have them, or of their occurrences."""
    n = F.count_distinct("section") if by == "sections" else F.count_distinct("page_id")
    return candidates.groupBy("ident").agg(n.alias("popularity"))


def next_keywords(popularity: DataFrame, used: DataFrame, k: int) -> DataFrame:
    """The k most popular identifiers not used yet."""
    return popularity.join(used.select("ident"), "ident", "left_anti").orderBy(F.desc("popularity"), "ident").limit(k)


def lottery(seed: int, n: int, key: str) -> Column:
    """An order that depends on seed, round and key alone."""
    return F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit(str(n)), F.col(key)))


@dataclass(frozen=True)
class EvidenceFirst:
    """Popular identifiers first, and sections where matches have gathered: those of most matching pages, or of the largest share."""

    k: int = 100_000
    min_hits: int = 100
    min_share: float = 0.10
    name: str = "evidence_first"
    order: str = "hits"

    def keywords(self, popularity: DataFrame, used: DataFrame, n: int) -> DataFrame:
        return next_keywords(popularity, used, self.k).select("ident")

    def sections(self, matches: DataFrame, sizes: DataFrame, n: int) -> tuple[DataFrame, list[Column]]:
        by = [F.desc("hits")] if self.order == "hits" else [F.desc(F.col("hits") / F.col("n_pages")), F.desc("hits")]
        return gate(matches, sizes, self.min_hits, self.min_share), by


@dataclass(frozen=True)
class UniformRandom:
    """Identifiers and sections by lot."""

    k: int = 100_000
    seed: int = 1
    name: str = "uniform_random"

    def keywords(self, popularity: DataFrame, used: DataFrame, n: int) -> DataFrame:
        return popularity.join(used.select("ident"), "ident", "left_anti").orderBy(lottery(self.seed, n, "ident"), "ident").limit(self.k).select("ident")

    def sections(self, matches: DataFrame, sizes: DataFrame, n: int) -> tuple[DataFrame, list[Column]]:
        return matches.join(sizes, "section"), [lottery(self.seed, n, "section")]


Policy = EvidenceFirst | UniformRandom


def _held(html: Column) -> Column:
    """The distinct tokens of html without its tags."""
    text = F.regexp_replace(html, r"(?s)<(script|style)\b.*?</\1>|<[^>]*>", " ")
    return F.array_distinct(tokens.split(text))


def page_words(pages: DataFrame) -> DataFrame:
    """section, page_id and the distinct tokens of each page's html without its tags: what a search engine knows, and no tree."""
    return pages.select("section", "page_id", F.explode(_held(F.col("html"))).alias("token"))


#: A tag without anything that a parser could read otherwise, and elements whose content is read in other ways.
_TAG = r"</?[a-zA-Z][a-zA-Z0-9]*(?: [a-zA-Z-]+=\"[^\"<>&]*\")*>"
_OTHERWISE = ("script", "style", "textarea", "title", "iframe", "xmp", "noembed", "noframes", "plaintext")


def words_of(pages: DataFrame) -> DataFrame:
    """section, page_id, held (the words of page_words() as an array), chars, and plain.

    plain: ASCII, simple tags and no references to characters, so that each
    leaf's tokens are surely among the page's words.
    """
    bare = F.regexp_replace("html", _TAG, " ")
    rows = pages.select("section", "page_id", "html", bare.alias("bare"))
    plain = (F.octet_length("html") == F.length("html")) & ~F.col("bare").contains("<") & ~F.col("bare").contains(">") & ~F.col("bare").contains("&")
    for tag in _OTHERWISE:
        plain = plain & ~F.lower("html").contains(f"<{tag}")
    rows = rows.select("section", "page_id", "html", "bare", F.coalesce(plain, F.lit(False)).alias("plain"))
    held = F.when(F.col("plain"), F.array_distinct(F.regexp_extract_all("bare", F.lit("[A-Za-z0-9]+"), F.lit(0)))).otherwise(_held(F.col("html")))
    return rows.select("section", "page_id", held.alias("held"), "plain", F.coalesce(F.length("html"), F.lit(0)).alias("chars"))


#: Pages of a section that one task holds, and their characters.
MOST_PAGES, MOST_CHARS = 20_000, 64_000_000
#: Tokens of the most pages that each task knows by heart; how many changes what is moved, never what is found.
COMMON = 512


class Learner:
    """Rules and candidates of admitted sections; a page is parsed once, when its section is admitted.

    pages: section, page_id, html.  provider: what search() takes; by default
    an inverted index of the pages' words.  relative: rules are cut relative to
    their section's best, in place of one threshold for rules and identifiers.

    Where the index is its own, sections of plain pages (words_of) that one
    task can hold are learnt in one go, a section at a time, from what the
    searches found on their pages; all others by joins of their leaves.
    """

    def __init__(self, pages: DataFrame, unique_share: float = 0.30, relative: bool = False, trust_rounds: int = 5, min_pages: int = rules.MIN_PAGES, provider: DataFrame | Provider | None = None):
        self.pages, self.unique_share, self.relative, self.trust_rounds, self.min_pages = pages, unique_share, relative, trust_rounds, min_pages
        self.held = stored(words_of(pages))
        words = self.held.select("section", "page_id", F.explode("held").alias("token"))
        self.own, self.provider = provider is None, words if provider is None else provider
        self.frequency = stored(words.groupBy("token").agg(F.count("*").alias("pages")))
        top = self.frequency.where(F.length("token") <= 64).orderBy(F.desc("pages"), "token").limit(COMMON).collect()
        self.common = [r["token"] for r in top]
        fits = (F.count("*") <= MOST_PAGES) & (F.sum("chars") <= MOST_CHARS) & F.bool_and("plain") & (F.count("page_id") == F.count("*")) & (F.count("*") == F.count_distinct("page_id"))
        every = stored(self.held.groupBy("section").agg(F.count_distinct("page_id").alias("n_pages"), fits.alias("fits")))
        self.sizes, self.fitting = every.select("section", "n_pages"), every.where(F.col("fits")).select("section")

    def find(self, keywords: DataFrame, done: DataFrame | None) -> DataFrame:
        """Where the keywords are found outside the sections done: section, page_id and token (null of another provider's)."""
        if not self.own:
            return _outside(search(self.provider, keywords), done).select("section", "page_id", F.lit(None).cast("string").alias("token"))
        asked = {r["ident"] for r in keywords.where(F.col("ident").isin(self.common)).collect()} if self.common else set()
        never = [t for t in self.common if t not in asked]
        held = F.filter("held", lambda t: ~t.isin(never)) if never else F.col("held")
        words = _outside(self.held, done).select("section", "page_id", F.explode(held).alias("token"))
        return search(words, keywords).select("section", "page_id", "token")

    def learn(self, sections: DataFrame, keywords: DataFrame, hits: DataFrame) -> tuple[DataFrame, DataFrame]:
        """Candidates of the sections, and where their regions hold and choose tokens (trust.places).

        hits: what find() gave for all the keywords on pages of these sections.
        """
        sections = sections.select("section")
        easy = sections.join(self.fitting, "section", "left_semi") if self.own else sections.limit(0)
        other = stored(sections.join(self.fitting, "section", "left_anti") if self.own else sections)
        parts = []
        if self.own:
            found = hits.join(easy, "section", "left_semi").select("section", "page_id", F.lit(None).cast("string").alias("html"), "token")
            asked = self.pages.join(easy, "section", "left_semi").select("section", "page_id", F.coalesce("html", F.lit("")).alias("html"), F.lit(None).cast("string").alias("token"))
            rows = asked.unionByName(found).repartition("section").groupBy("section", "page_id").agg(F.max("html").alias("html"), F.collect_set("token").alias("tokens"))
            parts.append(rules.valid_by_section(rows.where(F.col("html").isNotNull()), self.unique_share, self.min_pages))
        if not other.isEmpty():
            parts.append(self._joined(other, keywords))
        pages = stored(parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1]))
        candidates = stored(select.choose_nested(pages, self.frequency))
        each = pages.select("section", "page_id", F.explode("texts").alias("x")).select("section", F.concat_ws("#", "section", "x.region").alias("rule_id"), "page_id", F.col("x.text").alias("text"))
        return candidates, stored(trust.places(tokens.exploded(each), candidates))

    def _joined(self, sections: DataFrame, keywords: DataFrame) -> DataFrame:
        """What rules.valid_by_section() gives, of any pages, by joins of their leaves."""
        inside = stored(dom.leaves(self.pages.join(sections, "section", "left_semi")))
        held = inside.select("section", "page_id", "leaf_id", F.explode(F.array_distinct(tokens.split(F.col("text")))).alias("token"))
        made = rules.generate(search(held, keywords), inside, self.unique_share)
        applied = stored(rules.apply(made, inside))
        kept = rules.of(rules.validate(applied, min_pages=self.min_pages), applied).where(F.col("text").isNotNull())
        region = F.expr("substring(rule_id, length(section) + 2)").alias("region")
        return kept.groupBy("section", "page_id").agg(F.collect_list(F.struct(region, "text")).alias("texts"))

    def trusted(self, places: DataFrame, discards: DataFrame) -> DataFrame:
        """ident, rule_id and section of candidates whose rule and whose identifier the bipartite graph vouches for."""
        edges = stored(trust.edges_of(places, discards))
        idents, by_rule, _ = trust.reinforce(edges, eps=0.0, max_rounds=self.trust_rounds)
        if self.relative:
            kept = edges.join(trust.keep_relative(by_rule, edges).select(F.col("key").alias("rule_id")), "rule_id", "left_semi")
        else:
            kept = trust.kept(edges, idents, by_rule)
        return kept.select("ident", "rule_id", "section")


class Unfinished(RuntimeError):
    """The bound of rounds came before the end."""


def run(learner: Learner, seeds: DataFrame, policy: Policy, budget: int, max_rounds: int = 50, whole: bool = False) -> tuple[DataFrame, list[dict]]:
    """Trusted candidates of all admitted sections, and what each round cost and found.

    Ends when a round admits no section and no unused identifier is left.  All
    state is tables; of each round only counts come to the driver.  whole:
    Unfinished is raised where max_rounds come before that end.
    """
    used = keywords = stored(seeds.select("ident").distinct())
    seen = done = every = found = lost = kept = None
    known, history = 0, []
    for n in range(1, max_rounds + 1):
        seen = _gathered(seen, learner.find(keywords, done), done, n, ("section", "page_id", "token"))
        waiting = _outside(seen, done)
        admitted, order = policy.sections(matches(waiting), learner.sizes, n)
        admitted = stored(bound(admitted, budget, order).select("section", "n_pages"))
        sections, cost = admitted.agg(F.count("*"), F.coalesce(F.sum("n_pages"), F.lit(0))).first()
        if sections:
            fresh, places = learner.learn(admitted, used, waiting.join(admitted, "section", "left_semi"))
            discards = stored(trust.discards(places))
            done = admitted.select("section") if done is None else done.unionByName(admitted.select("section"))
            every = fresh if every is None else every.unionByName(fresh)
            found = places if found is None else found.unionByName(places)
            lost = discards if lost is None else lost.unionByName(discards)
            if n % TOGETHER == 0:
                done, every, found, lost = map(stored, (done, every, found, lost))
            kept = stored(learner.trusted(found, lost))
        total = kept.select("ident").distinct().count() if kept is not None else 0
        history.append({"round": n, "policy": policy.name, "sections_new": sections, "pages_cost": cost, "idents_new": total - known})
        known = total
        keywords = stored(policy.keywords(popularity(kept), used, n)) if kept is not None else keywords.limit(0)
        if not sections and not keywords.count():
            break
        used = used.unionByName(keywords)
        if n % TOGETHER == 0:
            used = stored(used)
    else:
        if whole:
            raise Unfinished(f"exploration isn't at its end after {max_rounds} rounds")
    return every.join(kept, ["ident", "rule_id"], "left_semi").select("rule_id", *(c for c in every.columns if c != "rule_id")) if kept is not None else used.limit(0), history


#: Rounds after which what was kept of each is brought together.
TOGETHER = 10


def _outside(rows: DataFrame, done: DataFrame | None) -> DataFrame:
    """Rows of sections not yet admitted."""
    return rows if done is None else rows.join(done.select("section"), "section", "left_anti")


def _gathered(before: DataFrame | None, hits: DataFrame, done: DataFrame | None, n: int, columns: tuple[str, ...] = ("section", "page_id")) -> DataFrame:
    """Matching pages so far; a page may come twice, and only what the round adds to sections not yet admitted is written."""
    fresh = _outside(hits.select(*columns), done).distinct()
    if before is None:
        return stored(fresh)
    if n % TOGETHER == 0:
        return stored(_outside(before, done).unionByName(fresh).distinct())
    return before.unionByName(stored(fresh))


def replay(postings: DataFrame, candidates: DataFrame, sizes: DataFrame, seeds: DataFrame, policy: Policy, budget: int, max_rounds: int = 30, whole: bool = False, first: DataFrame | None = None) -> tuple[DataFrame, list[dict]]:
    """The rounds of run() where each section's candidates are known beforehand: what policies cost, without learning again.

    Returns section and ident with the round that first found them, and the
    history.  whole: Unfinished is raised where max_rounds come before the end.
    first: where the seeds are found, if that is known.  A section is admitted
    once, so that popularity grows by what a round's sections add.
    """
    used = keywords = stored(seeds.select("ident").distinct())
    seen = done = popular = None
    history, written = [], []
    for n in range(1, max_rounds + 1):
        if seen is None and first is not None:
            seen = first
        else:
            seen = _gathered(seen, search(postings, keywords), done, n)
        waiting = _outside(seen, done)
        admitted, order = policy.sections(matches(waiting), sizes, n)
        admitted = stored(bound(admitted, budget, order).select("section", "n_pages", F.lit(n).alias("round")))
        sections, cost = admitted.agg(F.count("*"), F.coalesce(F.sum("n_pages"), F.lit(0))).first()
        if sections:
            done = admitted if done is None else stored(done.unionByName(admitted))
        if sections or popular is None:
            added = popularity(candidates.join(admitted.select("section"), "section", "left_semi"))
            if popular is not None:
                added = popular.join(keywords, "ident", "left_anti").unionByName(added).groupBy("ident").agg(F.sum("popularity").alias("popularity"))
            popular = stored(added)
            written.append(popular)
            forget(*written[:-1])
            written = written[-1:]
        keywords = stored(policy.keywords(popular, used, n))
        fresh = keywords.count()
        history.append({"round": n, "policy": policy.name, "sections_new": sections, "pages_cost": cost, "keywords_next": fresh})
        if not sections and not fresh:
            break
        used = used.unionByName(keywords)
    else:
        if whole:
            raise Unfinished(f"the replay isn't at its end after {max_rounds} rounds")
    if done is None:
        done = sizes.limit(0).withColumn("round", F.lit(0))
    return candidates.select("section", "ident", "page_id").join(done.select("section", "round"), "section"), history
