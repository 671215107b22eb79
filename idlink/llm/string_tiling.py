"""Benchmark decontamination by greedy string tiling.

A document and a test item that share a seed (a few words in a row) are tiled:
the longest common run of words that no earlier tile touches is marked again
and again, found by running Karp-Rabin hashes at falling lengths.  The share
of the item's words under tiles tells contamination, in whatever order the
item's passages stand in the document.

The item's words under shared seeds bound that share from above, so that only
pairs are tiled that can reach the threshold or pass the document's best.

Words are runs of letters, digits and marks; of scripts written without spaces
every character is a word.
"""

from __future__ import annotations

import heapq
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from idlink.llm.common import checkpointed, slices, small_batches
from idlink.llm.hashed_words import shingles, words

#: Words of a seed and of the shortest tile, and the share of an item that tells contamination.
LEAST, THRESHOLD = 5, 0.5
SLICE = 2 << 20
NEW = ("coverage", "item_id", "n_items", "contaminated")
_LAST = 1 << 62
#: Bytes of items that all tasks get at once; more items go in further rounds.
BLOCK_BYTES = 16 << 20
_PRIME, _RADIX = (1 << 61) - 1, 1_000_003

#: Scripts written without spaces between words (fixed values).
UNSPACED = ("Han", "Hiragana", "Katakana", "Thai", "Lao", "Khmer", "Myanmar", "Tibetan")
#: Seeds of documents with the items that have them, looked at together at most.
PAIR_ROWS = 2_000_000


@cache
def kinds() -> np.ndarray:
    """For each code point 0 outside of words, 1 within them, 2 for a word by itself."""
    every = "".join(map(chr, (*range(0xD800), *range(0xE000, 0x110000))))
    out = np.zeros(0x110000, np.uint8)
    alone = "".join(rf"\p{{Script={name}}}" for name in UNSPACED)
    for kind, pattern in ((1, r"[\p{L}\p{N}\p{M}]+"), (2, rf"[[{alone}]&&[\p{{L}}\p{{N}}]]+")):
        for found in regex.finditer(pattern, every, regex.V1):
            a, b = (x + 0x800 * (x >= 0xD800) for x in (found.start(), found.end() - 1))
            out[a : b + 1] = kind
    return out


def tokens(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words, in lower case, and the index of each one's text."""
    lower = pc.utf8_lower(column.cast(pa.large_string()).fill_null(""))
    points = np.frombuffer("".join(lower.to_pylist()).encode("utf-32-le"), "<u4")
    starts = np.concatenate([[0], np.cumsum(np.asarray(pc.utf8_length(lower)).astype(np.int64))])
    kind = kinds()[points]
    h, text, _, _ = words(points, starts, kind > 0, kind == 2)
    return h, text


def _windows(seq: list[int], marked: bytearray, size: int):
    """Start and running hash of every window of `size` words without a mark."""
    top, h, run = pow(_RADIX, size, _PRIME), 0, 0
    for i, word in enumerate(seq):
        if marked[i]:
            h = run = 0
            continue
        h = (h * _RADIX + word + 1) % _PRIME
        run += 1
        if run > size:
            h = (h - (seq[i - size] + 1) * top) % _PRIME
        if run >= size:
            yield i - size + 1, h


def tiles(doc: list[int], item: list[int], least: int) -> list[tuple[int, int, int]]:
    """Place in the document, place in the item and length of each tile; negative words match nothing."""
    doc_marked, item_marked = bytearray(w < 0 for w in doc), bytearray(w < 0 for w in item)
    found, size = [], max(least, len(item))

    def common(d: int, i: int, most: int) -> int:
        n = 0
        while n < most and d + n < len(doc) and i + n < len(item) and doc[d + n] == item[i + n] and not doc_marked[d + n] and not item_marked[i + n]:
            n += 1
        return n

    while True:
        at: dict[int, list[int]] = {}
        for i, h in _windows(item, item_marked, size):
            at.setdefault(h, []).append(i)
        heap = []
        for d, h in _windows(doc, doc_marked, size):
            for i in at.get(h, ()):
                before = d and i and doc[d - 1] == item[i - 1] and not doc_marked[d - 1] and not item_marked[i - 1]
                if not before and (n := common(d, i, len(item))) >= size:
                    heap.append((-n, d, i))
        heapq.heapify(heap)
        while heap:
            n, d, i = heapq.heappop(heap)
            free = common(d, i, -n)
            if free < -n:  # an earlier tile has taken a part: what is left on either side of it comes again
                if free >= size:
                    heapq.heappush(heap, (-free, d, i))
                skip = free
                while skip < -n and (doc_marked[d + skip] or item_marked[i + skip]):
                    skip += 1
                if -n - skip >= size:
                    heapq.heappush(heap, (n + skip, d + skip, i + skip))
                continue
            found.append((d, i, free))
            doc_marked[d : d + free] = item_marked[i : i + free] = b"\1" * free
        if size == least:
            return found
        size = max(least, size // 2)


class Items:
    """Test items as words, with the places of each seed in one sorted array."""

    def __init__(self, ids: list[int], column: pa.Array, least: int):
        h, text = tokens(column)
        bounds = np.searchsorted(text, np.arange(len(ids) + 1))
        self.ids, self.least = ids, least
        self.words = [h[a:b].astype(np.int64) & ((1 << 62) - 1) for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
        self.sizes = np.diff(bounds)
        seeds = shingles(h, least)
        inside = np.flatnonzero(text[: len(seeds)] == text[len(h) - len(seeds) :]) if len(seeds) else np.zeros(0, np.int64)
        order = inside[np.argsort(seeds[inside], kind="stable")]
        self.of, self.place = text[order], order - bounds[text[order]]
        self.seeds, self.first = np.unique(seeds[order], return_index=True)
        self.first = np.append(self.first, len(order))
        by_item = np.lexsort((np.repeat(np.arange(len(self.seeds)), np.diff(self.first)), self.of))
        self.own = np.split(np.repeat(np.arange(len(self.seeds)), np.diff(self.first))[by_item], np.searchsorted(self.of[by_item], np.arange(1, len(ids))))
        # most words start no seed of any item: a bit for each seed sorts those out
        self.bits = np.zeros(1 << 20, bool)
        self.bits[(self.seeds & np.uint64((1 << 20) - 1)).astype(np.int64)] = True

    def found(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Words of the texts, and the text, place and seed of each seed found in them."""
        h, text = tokens(column)
        every, none = shingles(h, self.least), np.zeros(0, np.int64)
        if not len(every) or not len(self.seeds):
            return h, none, none, none
        maybe = np.flatnonzero(self.bits[(every & np.uint64((1 << 20) - 1)).astype(np.int64)])
        maybe = maybe[text[maybe] == text[maybe + self.least - 1]]
        at = np.minimum(np.searchsorted(self.seeds, every[maybe]), len(self.seeds) - 1)
        hit = self.seeds[at] == every[maybe]
        return h, text[maybe[hit]], maybe[hit], at[hit]

    def bounds(self, row: np.ndarray, seed: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Text, item and the number of the item's words under seeds that the text has: no tiling covers more."""
        pair = np.unique(row * np.int64(len(self.seeds)) + seed)
        row, seed = np.divmod(pair, len(self.seeds))
        n = np.diff(self.first)[seed]
        at = np.repeat(self.first[:-1][seed], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        row, item, place = np.repeat(row, n), self.of[at], self.place[at]
        order = np.lexsort((place, item, row))
        row, item, place = row[order], item[order], place[order]
        new = np.ones(len(row), bool)
        new[1:] = (row[1:] != row[:-1]) | (item[1:] != item[:-1])
        step = np.full(len(row), self.least)
        step[:-1] = np.where(new[1:], self.least, np.minimum(self.least, np.diff(place)))
        first = np.flatnonzero(new)
        return row[first], item[first], np.add.reduceat(step, first) if len(first) else step

    def coverage(self, column: pa.Array, threshold: float) -> list[dict[int, float]]:
        """For each text the shares of items, by their index, that tiles cover: of all that reach the threshold, and of the most."""
        out: list[dict[int, float]] = [{} for _ in range(len(column))]
        h, row, place, seed = self.found(column)
        if not len(row):
            return out
        plain = h.astype(np.int64) & ((1 << 62) - 1)
        edge = np.searchsorted(row, np.arange(len(column) + 1))
        load = np.concatenate([[0], np.cumsum(np.diff(self.first)[seed])])[edge]
        start = 0
        while start < len(column):
            stop = max(start + 1, int(np.searchsorted(load, load[start] + PAIR_ROWS, "right")) - 1)
            part = slice(edge[start], edge[stop])
            text, item, most = self.bounds(row[part], seed[part])
            share = most / self.sizes[item]
            order = np.lexsort((item, -share, text))
            best: dict[int, float] = {}
            for t, i, bound in zip(text[order].tolist(), item[order].tolist(), share[order].tolist(), strict=True):
                if bound < threshold and bound < best.get(t, 0.0):
                    continue
                own = slice(edge[t], edge[t + 1])
                held = np.isin(seed[own], self.own[i])
                covered = self.tiled(plain, place[own][held].tolist(), i)
                if covered:
                    out[t][i] = covered
                    best[t] = max(best.get(t, 0.0), covered)
            start = stop
        return out

    def tiled(self, plain: np.ndarray, places: list[int], item: int) -> float:
        """The share of the item under tiles, from the text's words under seeds, parted by a word that matches none."""
        near: list[int] = []
        end = -1
        for p in places:
            if p > end:
                near.append(-1)
            near.extend(plain[max(p, end) : p + self.least].tolist())
            end = p + self.least
        word_list = self.words[item].tolist()
        return sum(n for _, _, n in tiles(near, word_list, self.least)) / len(word_list)


def tested(docs: DataFrame, benchmark: DataFrame, least: int = LEAST, threshold: float = THRESHOLD, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """`docs` with coverage (the most of any item), item_id (of that; the smallest of equals), n_items and contaminated.

    contaminated: `n_items` items, one at least, are covered to `threshold` or
    more.  Items of fewer than `least` words, or without text, prove nothing.
    A null or empty text has coverage 0 and a null item_id; texts of any length
    are read whole; equal texts get equal results.  All rows and columns of
    docs stay (a column named as one of the four is replaced); an empty
    benchmark leaves all clean, an empty table gives no rows.

    Items that fit in one block go to the tasks together, in a pass over the
    documents without a shuffle.  More items go in blocks, each a pass of its
    own over the texts, whose findings are written out before the next block's
    items are sent, so that one block is resident at a time.
    """
    docs = docs.select(*(c for c in docs.columns if c not in NEW))
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where(F.col("text").isNotNull())
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, int(-(-total // block_bytes)))
    if blocks == 1:
        return _passed(docs, _sent(docs, items, least), threshold).withColumn("contaminated", F.col("n_items") > 0)
    text = F.col("text").cast("string")
    key = [F.xxhash64(text).alias("__h1"), F.xxhash64(F.lit(1), F.reverse(text)).alias("__h2")]
    found = None
    for block in range(blocks):
        shared = _sent(docs, items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == block), least)
        hits = _passed(docs.select(text.alias("text"), *key), shared, threshold).where("coverage > 0").select("__h1", "__h2", *NEW[:3]).distinct()
        hits = checkpointed(hits)
        shared.destroy()
        found = hits if found is None else found.unionByName(hits)
    first = F.struct((-F.col("coverage")).alias("less"), F.coalesce("item_id", F.lit(_LAST)).alias("item"))
    found = found.groupBy("__h1", "__h2").agg(F.max("coverage").alias("coverage"), F.min(first).alias("first"), F.sum("n_items").alias("n_items"))
    item = F.when(F.col("first.item") != _LAST, F.col("first.item"))
    found = checkpointed(found.select("__h1", "__h2", F.col("coverage").alias("__c"), item.alias("__i"), F.col("n_items").alias("__n")))
    joined = docs.select("*", *key).join(found, ["__h1", "__h2"], "left")
    columns = (F.coalesce("__c", F.lit(0.0)).alias("coverage"), F.col("__i").alias("item_id"), F.coalesce("__n", F.lit(0).cast("long")).alias("n_items"))
    return joined.select(*(F.col(f"`{c}`") for c in docs.columns), *columns).withColumn("contaminated", F.col("n_items") > 0)


def _sent(docs: DataFrame, items: DataFrame, least: int):
    rows = items.toArrow()
    column = rows["text"].combine_chunks() if len(rows) else pa.array([], pa.string())
    return docs.sparkSession.sparkContext.broadcast(Items(rows["item_id"].to_pylist(), column, least))


def _passed(docs: DataFrame, shared, threshold: float) -> DataFrame:
    """`docs` with coverage, item_id and n_items by the items of one block."""
    names = docs.columns

    def run(batches):
        found = shared.value
        for b in slices(batches, limit=SLICE):
            coverage, item_id, n_items = [0.0] * b.num_rows, [None] * b.num_rows, [0] * b.num_rows
            for i, of in enumerate(found.coverage(b.column("text"), threshold)):
                for k, share in of.items():
                    n_items[i] += share >= threshold
                    key = found.ids[k] if found.ids[k] is not None else _LAST
                    if share > coverage[i] or (share == coverage[i] and key < (item_id[i] if item_id[i] is not None else _LAST)):
                        coverage[i], item_id[i] = share, found.ids[k]
            columns = [pa.array(coverage, pa.float64()), pa.array(item_id, pa.int64()), pa.array(n_items, pa.int64())]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), *columns], names=[*names, *NEW[:3]])

    schema = StructType([*docs.schema, StructField("coverage", DoubleType()), StructField("item_id", LongType()), StructField("n_items", LongType())])
    return small_batches(docs).mapInArrow(run, schema)
