"""Language identification by interpolated Kneser-Ney models of characters.

Counts of symbol 5-grams within words are taken over every training row, and
one model a language is made of them: for each order an array sorted by the
gram's 60-bit code, with its log probability.  A text goes to the language of
least cross-entropy a symbol; one whose cross-entropy is beyond what training
texts show is marked as rejected.

A letter below U+0800 is a symbol; any other is a leading symbol, which only
such letters have, and a trailing one, so that no two letters share a spelling.

Every gram keeps its full count.  Models of few grams are sent to the tasks;
larger ones stay tables, and the texts' words are joined with them.  Both ways
compute the same probabilities.
"""

from __future__ import annotations

from bisect import bisect_right
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from idlink.llm.common import by_slice, checkpointed, fold, slices, small_batches

ORDER, WIDTH = 5, 12
#: Letters from WIDE on are spelt as two symbols; SYMBOLS is the number of symbols but for EDGE.
EDGE, WIDE = 1, 1 << 11
SYMBOLS = WIDE + (0x110000 >> 11)
#: Most grams, summed over languages, that tasks are sent; models of more stay tables and are joined.
MOST_SENT = 2_000_000
#: The share of training texts that the rejection limit accepts.
ACCEPTED = 0.995
#: Ranges that values are counted in at once, and values that the driver sorts, to find one of a given rank.
RANGES, SORTED = 4096, 4096
#: Words whose sums a worker remembers.
MEMORY = 300_000
#: How sharply the score falls with the lead of the best language in nats a symbol.
SHARPNESS = 12.0
WORDS = regex.compile(r"\p{L}+")
#: The log probability of a symbol in no context, were all alike.
BASE = -float(np.log(SYMBOLS + 2.0))


def grams(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the ORDER-grams that end at each symbol of each word, its end included, and the word of each."""
    length = np.fromiter(map(len, words), np.int64, len(words))
    points = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.int64)
    wide = points >= WIDE
    letters = points + 2
    if wide.any():
        width = 1 + wide
        ends = np.cumsum(width)
        letters = np.empty(ends[-1], np.int64)
        letters[ends - 1] = points % WIDE + 2
        letters[ends[wide] - 2] = points[wide] // WIDE + WIDE + 2
        length = np.diff(np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(length)])])
    starts = np.concatenate([[0], np.cumsum(length + 2)])
    symbols = np.full(starts[-1], EDGE, np.int64)
    within = np.ones(starts[-1], bool)
    within[starts[:-1]] = False
    within[starts[1:] - 1] = False
    symbols[within] = letters
    word = np.repeat(np.arange(len(words)), length + 2)
    into = np.arange(starts[-1]) - starts[word]
    code = np.zeros(starts[-1], np.int64)
    for j in range(ORDER):
        ok = into >= j
        code[ok] |= symbols[np.flatnonzero(ok) - j] << (WIDTH * j)
    ends = into > 0
    return code[ends], word[ends]


def _summed(codes: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    unique, inverse = np.unique(codes, return_inverse=True)
    return unique, np.bincount(inverse, counts, len(unique))


def gram_counts(docs: DataFrame) -> DataFrame:
    """lang, code and n of every gram in rows with a language; partitions add up their own before the shuffle."""

    def count(batches):
        words: dict[str, Counter] = defaultdict(Counter)

        def flushed():
            for lang, of in words.items():
                code, word = grams(list(of))
                unique, n = _summed(code, np.fromiter(of.values(), np.float64, len(of))[word])
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(unique), pa.string()), pa.array(unique), pa.array(n.astype(np.int64))], names=["lang", "code", "n"])
            words.clear()

        for b in slices(batches):
            for lang, text in zip(b.column("lang").to_pylist(), b.column("text").to_pylist(), strict=True):
                words[lang].update(WORDS.findall(text.lower()))
            if sum(map(len, words.values())) > MEMORY:
                yield from flushed()
        yield from flushed()

    rows = docs.select(F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text")).where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    return small_batches(rows).mapInArrow(count, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))


class Model:
    """One language: for each order sorted gram codes with log probabilities, and sorted contexts with the weights of shorter ones."""

    def __init__(self, codes: np.ndarray, counts: np.ndarray):
        of = [(codes, counts)]
        for order in range(ORDER - 1, 0, -1):  # from the longest grams to single symbols: below the longest, in how many contexts a gram occurs
            longer, _ = of[0]
            of.insert(0, _summed(longer & ((1 << WIDTH * order) - 1), np.ones(len(longer))))
        self.codes, self.logs, self.contexts, self.weights = [], [], [], []
        below = np.zeros(0)
        for order, (own, n) in enumerate(of, 1):
            discount = _discount((n == 1).sum(), (n == 2).sum())
            contexts, at = np.unique(own >> WIDTH, return_inverse=True)
            total, kinds = np.bincount(at, n, len(contexts)), np.bincount(at, minlength=len(contexts))
            weight = discount * kinds / np.maximum(total, 1)
            lower = np.full(len(own), np.exp(BASE)) if order == 1 else below[np.searchsorted(self.codes[-1], own & ((1 << WIDTH * (order - 1)) - 1))]
            below = (n - discount) / total[at] + weight[at] * lower
            for held, value in ((self.codes, own), (self.logs, np.log(below)), (self.contexts, contexts), (self.weights, np.log(weight))):
                held.append(value if value.dtype == np.int64 else value.astype(np.float32))

    def of(self, codes: np.ndarray, order: int = ORDER) -> np.ndarray:
        """Log probability of each gram's last symbol; unseen grams go to their shorter context."""
        if not order:
            return np.full(len(codes), BASE, np.float32)
        table = self.codes[order - 1]
        at = np.minimum(np.searchsorted(table, codes), max(len(table) - 1, 0))
        found = table[at] == codes if len(table) else np.zeros(len(codes), bool)
        out = np.empty(len(codes), np.float32)
        out[found] = self.logs[order - 1][at[found]]
        if not found.all():
            rest = codes[~found]
            shorter = self.of(rest & ((1 << WIDTH * (order - 1)) - 1), order - 1)
            contexts = self.contexts[order - 1]
            if len(contexts):
                at = np.minimum(np.searchsorted(contexts, rest >> WIDTH), len(contexts) - 1)
                shorter = shorter + self.weights[order - 1][at] * (contexts[at] == rest >> WIDTH)
            out[~found] = shorter
        return out


class Models:
    """The models of all languages, each with sorted arrays of its own."""

    def __init__(self, langs: list[str], counted: dict[str, tuple[np.ndarray, np.ndarray]]):
        self.langs = langs
        self.each = [Model(*counted[lang]) for lang in langs]

    def of(self, codes: np.ndarray) -> np.ndarray:
        """Log probability of each gram's last symbol, a column a language; codes should be sorted."""
        return np.stack([m.of(codes) for m in self.each], 1) if self.each else np.zeros((len(codes), 0), np.float32)


def _discount(once, twice) -> float:
    return min(0.95, max(0.1, once / (once + 2.0 * twice))) if once else 0.5


class Tables:
    """The same models as tables of any size: of each order the counts by language and gram, and the totals by context."""

    def __init__(self, langs: list[str], counts: DataFrame):
        self.langs = langs
        levels = [counts.select("lang", "code", "n")]
        for order in range(ORDER - 1, 0, -1):
            levels.insert(0, checkpointed(levels[0].groupBy("lang", F.col("code").bitwiseAND(F.lit((1 << WIDTH * order) - 1)).alias("code")).agg(F.count("*").alias("n"))))
        self.seen: list[DataFrame] = []
        self.contexts: list[DataFrame] = []
        at = F.create_map(*(F.lit(x) for pair in zip(langs, range(len(langs)), strict=True) for x in pair))
        for level in levels:
            found = level.groupBy("lang").agg(F.count_if(F.col("n") == 1).alias("once"), F.count_if(F.col("n") == 2).alias("twice")).collect()
            discount = F.element_at(F.create_map(*(F.lit(x) for r in found for x in (r["lang"], float(_discount(r["once"], r["twice"]))))), F.col("lang"))
            context = F.shiftright("code", WIDTH).alias("context")
            totals = level.groupBy("lang", context).agg(F.sum("n").alias("total"), F.count("*").alias("kinds"))
            totals = checkpointed(totals.select(F.element_at(at, F.col("lang")).alias("at"), "context", "total", (discount * F.col("kinds") / F.col("total")).alias("weight")))
            rows = level.select(F.element_at(at, F.col("lang")).alias("at"), "code", context, (F.col("n") - discount).alias("left"))
            rows = rows.join(totals.select("at", "context", "total"), ["at", "context"])
            self.seen.append(checkpointed(rows.groupBy("code").agg(F.collect_list(F.struct("at", (F.col("left") / F.col("total")).alias("v"))).alias("seen"))))
            self.contexts.append(checkpointed(totals.groupBy("context").agg(F.collect_list(F.struct("at", F.col("weight").alias("v"))).alias("weights"))))

    def _spread(self, sparse: str, missing: float) -> Column:
        """An array by language of the sparse (at, v) list."""
        by_lang = F.map_from_entries(F.coalesce(F.col(sparse), F.array().cast("array<struct<at:int,v:double>>")))
        return F.transform(F.sequence(F.lit(0), F.lit(len(self.langs) - 1)), lambda i: F.coalesce(F.try_element_at(by_lang, i), F.lit(missing)))

    def of(self, codes: DataFrame, order: int = ORDER) -> DataFrame:
        """code and p, each language's probability of the gram's last symbol, of the distinct `codes`."""
        if not order:
            return codes.select("code", F.array_repeat(F.lit(float(np.exp(BASE))), len(self.langs)).alias("p"))
        shorter = F.col("code").bitwiseAND(F.lit((1 << WIDTH * (order - 1)) - 1))
        lower = self.of(codes.select(shorter.alias("code")).distinct(), order - 1)
        rows = codes.withColumns({"shorter": shorter, "context": F.shiftright("code", WIDTH)})
        rows = rows.join(self.seen[order - 1], "code", "left").join(self.contexts[order - 1], "context", "left")
        rows = rows.join(lower.select(F.col("code").alias("shorter"), F.col("p").alias("lower")), "shorter")
        mixed = F.zip_with(self._spread("weights", 1.0), F.col("lower"), lambda w, p: w * p)
        return checkpointed(rows.select("code", F.zip_with(self._spread("seen", 0.0), mixed, lambda s, p: s + p).alias("p")))


def learned(docs: DataFrame, parts: int = 4, held_out: int = 2, most_sent: int | None = None) -> Models | Tables:
    """Models of the languages named in the rows outside the held-out fold, by the counts of all of their grams."""
    counts = checkpointed(gram_counts(docs.where((fold(F.col("doc_id"), parts) != held_out) & F.col("doc_id").isNotNull())))
    langs = sorted(r["lang"] for r in counts.select("lang").distinct().collect())
    if counts.count() > (MOST_SENT if most_sent is None else most_sent):
        return Tables(langs, counts)
    rows = counts.select(F.array_position(F.array(*map(F.lit, langs)), F.col("lang")).cast("int").alias("at"), "code", "n").toArrow() if langs else None
    counted = {}
    for i, lang in enumerate(langs, 1):
        own = rows.filter(pc.equal(rows["at"], i))
        code, n = np.asarray(own["code"]).astype(np.int64), np.asarray(own["n"]).astype(np.float64)
        order = np.argsort(code)
        counted[lang] = code[order], n[order]
    return Models(langs, counted)


def _joined_entropies(docs: DataFrame, models: Tables) -> DataFrame:
    """What entropies() gives, by joins of the texts' words with the models' tables."""

    def split(batches):
        for b in slices(batches):
            ids, letters, words, times = [], [], [], []
            for doc_id, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True):
                found = Counter(WORDS.findall(text.lower())) if text else Counter()
                ids.append(doc_id)
                letters.append(sum(len(w) * n for w, n in found.items()))
                words.append(list(found))
                times.append(list(found.values()))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(letters, pa.int64()), pa.array(words, pa.list_(pa.string())), pa.array(times, pa.list_(pa.int64()))], names=["doc_id", "letters", "words", "times"])

    def spelled(batches):
        for b in batches:
            for i in range(0, b.num_rows, 50_000):
                part = b.column("word").slice(i, 50_000)
                code, word = grams(part.to_pylist())
                yield pa.RecordBatch.from_arrays([part.take(pa.array(word)), pa.array(code)], names=["word", "code"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    # numbered before the checkpoint: rows may repeat an id or have none
    rows = checkpointed(small_batches(rows).mapInArrow(split, "doc_id long, letters long, words array<string>, times array<long>").withColumn("row", F.monotonically_increasing_id()))
    held = rows.select("row", F.explode(F.arrays_zip("words", "times")).alias("w")).select("row", F.col("w.words").alias("word"), F.col("w.times").alias("times"))
    spelt = checkpointed(held.select("word").distinct().mapInArrow(spelled, "word string, code long"))
    logs = models.of(spelt.select("code").distinct())
    each = [F.sum(F.log(F.col("p")[i])).alias(f"l{i}") for i in range(len(models.langs))]
    words = spelt.join(logs, "code").groupBy("word").agg(F.count("*").alias("symbols"), *each)
    sums = [F.sum(F.col(f"l{i}") * F.col("times")) for i in range(len(models.langs))]
    totals = held.join(words, "word").groupBy("row").agg(F.sum(F.col("symbols") * F.col("times")).alias("symbols"), F.array(*sums).alias("total"))
    out = rows.select("row", "doc_id", "letters").join(totals, "row", "left").withColumn("each", F.transform("total", lambda x: -x / F.col("symbols")))
    least = F.array_min("each")
    share = 1 / F.aggregate("each", F.lit(0.0), lambda a, x: a + F.exp(-SHARPNESS * (x - least)))
    name = F.element_at(F.array(*map(F.lit, models.langs)), F.array_position("each", least).cast("int"))
    usable = F.col("symbols") > 0
    return out.select("doc_id", "letters", F.when(usable, name).otherwise("und").alias("lang_pred"), F.when(usable, share).otherwise(0.0).alias("score"), F.when(usable, least).alias("entropy"))


def entropies(docs: DataFrame, models: Models | Tables) -> DataFrame:
    """doc_id, letters, lang_pred, score and entropy (nats a symbol in that language) of every text."""
    if isinstance(models, Tables):
        return _joined_entropies(docs, models)
    shared = docs.sparkSession.sparkContext.broadcast(models)
    schema = "doc_id long, letters long, lang_pred string, score double, entropy double"

    def make():
        models = shared.value
        known: dict[str, int] = {}
        sums, sizes = np.zeros((0, len(models.langs)), np.float32), np.zeros(0, np.int64)

        def work(batch: pa.RecordBatch) -> dict:
            nonlocal sums, sizes
            found = [WORDS.findall(t.lower()) if t else [] for t in batch.column("text").to_pylist()]
            if len(known) > MEMORY:
                known.clear()
                sums, sizes = sums[:0], sizes[:0]
            new = list({w for words in found for w in words if w not in known})
            if new and models.langs:
                pieces, widths = [sums], [sizes]
                for i in range(0, len(new), 50_000):
                    part = new[i : i + 50_000]
                    code, word = grams(part)
                    unique, inverse = np.unique(code, return_inverse=True)
                    logs = models.of(unique)[inverse]
                    first = np.flatnonzero(np.diff(word, prepend=-1))
                    pieces.append(np.add.reduceat(logs, first, axis=0))
                    widths.append(np.bincount(word, minlength=len(part)))
                known.update(zip(new, range(len(sizes), len(sizes) + len(new)), strict=True))
                sums, sizes = np.concatenate(pieces), np.concatenate(widths)
            n, letters = len(found), [sum(map(len, words)) for words in found]
            total, symbols = np.zeros((n, len(models.langs))), np.zeros(n, np.int64)
            if models.langs:
                for i, words in enumerate(found):
                    if words:
                        at = np.fromiter(map(known.__getitem__, words), np.int64, len(words))
                        total[i], symbols[i] = sums[at].sum(0, dtype=np.float64), sizes[at].sum()
            usable = symbols > 0
            entropy = -total / np.maximum(symbols, 1)[:, None]
            best = entropy.argmin(1) if models.langs else np.zeros(n, int)
            least = entropy[np.arange(n), best] if models.langs else np.zeros(n)
            score = 1 / np.exp(-SHARPNESS * (entropy - least[:, None])).sum(1) if models.langs else np.zeros(n)
            return {
                "doc_id": batch.column("doc_id"),
                "letters": letters,
                "lang_pred": [models.langs[b] if u else "und" for b, u in zip(best.tolist(), usable.tolist(), strict=True)],
                "score": np.where(usable, score, 0.0),
                "entropy": pa.array(least, mask=~usable),
            }

        return work

    return by_slice(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), make, schema)


def percentile(rows: DataFrame, column: str, share: float) -> float | None:
    """The exact percentile over all values, with what F.percentile() gives between two; null without any.

    F.percentile() gathers all values in one task.  Here they are counted in
    ranges, and again within the one range that holds the rank, until it has few.
    """
    x = F.col(column)
    n, low, high = rows.agg(F.count(x), F.min(x), F.max(x)).first()
    if not n:
        return None
    at = share * (n - 1)
    rank, before = int(at), 0
    inside = n
    while low < high and inside > SORTED:
        place = F.least(F.floor((x - F.lit(low)) / F.lit((high - low) / RANGES)), F.lit(RANGES - 1)).alias("range")
        for _, inside, low, high in sorted(map(tuple, rows.where(x.between(low, high)).groupBy(place).agg(F.count(x), F.min(x), F.max(x)).collect())):  # noqa: B007
            if before + inside > rank:
                break
            before += inside
    value, upto = low, before + inside
    if low < high:
        values = sorted(r[0] for r in rows.where(x.between(low, high)).select(column).collect())
        value, upto = values[rank - before], before + bisect_right(values, values[rank - before])
    if at == rank or rank + 1 < upto:
        return float(value)
    return float(value + (at - rank) * (rows.where(x > F.lit(value)).agg(F.min(x)).first()[0] - value))


def rejection_limit(found: DataFrame, parts: int = 4, held_out: int = 2) -> float:
    """The entropy that all but a few of the training texts, of all of them, stay under; infinite without any.

    found: what entropies() gives.
    """
    training = found.where((fold(F.col("doc_id"), parts) != held_out) & F.col("doc_id").isNotNull())
    limit = percentile(training, "entropy", ACCEPTED)
    return float("inf") if limit is None else limit


def identified(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score, entropy and rejected of every document.

    docs: doc_id, text and lang; lang is read of training rows alone (crc32 of
    the id, modulo 4, not 2) and other columns never.  All grams of all
    training rows count, however many there are, and so do all training texts for
    the limit of rejection.  Texts are read whole, however
    long, by their distinct words.  A null text, one without
    letters, or any text where no training row names a language, is `und` with
    score 0 and no entropy.  Ties go to the language first in order.  Equal
    texts get equal results; an empty table gives no rows.
    """
    models = learned(docs)
    found = checkpointed(entropies(docs, models))
    limit = rejection_limit(found)
    held_out = fold(F.col("doc_id"), 4) == 2
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "entropy", F.coalesce(F.col("entropy") > limit, F.lit(True)).alias("rejected"))
