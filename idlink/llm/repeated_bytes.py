"""Suffix-array deduplication of byte strings that repeat across a corpus.

Every string of `length` bytes is keyed by the least hashed gram within it, so
that equal strings meet under one key; the strings that share a key in a text
follow each other and make one block.  Blocks that are equal as a whole are
settled by comparing their places, by a 64-bit signature of their bytes.  Only
blocks that share a key and differ travel with their bytes: per task, the
suffixes at their strings' starts are sorted to `length` bytes, and in each
class of equals the earliest stays.

A key of many differing blocks is split before that: their strings are parted
by the place of the gram within the string, CORE places together, and by the
bytes that all strings of such a part have in common around the gram.  Equal
strings have the gram at the same place, so that they stay together.

Grams that are frequent in the corpus are avoided as keys where a string has
others, so that a common passage makes few keys, all of equal blocks; equal
blocks of a task are settled before the shuffle, so that such a key brings no
more than one row from each chunk of input.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from idlink.llm.common import by_slice, checkpointed, packed, slices, small_batches, unpacked
from idlink.llm.hashed_words import mixed, utf8
from idlink.llm.suffix_order import ordered

LENGTH, GRAM = 100, 24
#: Differing blocks of a key from which on it is split, and places of the gram that stay together.
HOT_ROWS, CORE = 64, 20
SLICE, PIECE = 2 << 20, 4 << 20
#: Anchors that a task's summary of frequent ones holds, those kept of all tasks, the least count, and bits of their filter.
SUMMARY, FREQUENT, LEAST, FILTER_BITS = 50_000, 400_000, 6, 1 << 24
#: Anchors that a task settles among themselves before the shuffle, and block bytes that it sorts at once.
CHUNK_ROWS, SORT_BYTES = 200_000, 2 << 20
_MASK = (1 << 64) - 1
_BASE = 0x9E3779B97F4A7C15


def gram_hashes(raw: np.ndarray, gram: int) -> np.ndarray:
    """Hash of the `gram` bytes from each place, by doubling."""
    spans, size = {1: raw.astype(np.uint64) + np.uint64(1)}, 1
    while size * 2 <= gram:
        g = spans[size]
        spans[size * 2] = g[:-size] * np.uint64(pow(_BASE, size, 1 << 64)) + g[size:]
        size *= 2
    out, done = None, 0
    for size in sorted(spans, reverse=True):
        if done + size <= gram:
            n = len(raw) - done - size + 1
            out = spans[size] if out is None else out[:n] * np.uint64(pow(_BASE, size, 1 << 64)) + spans[size][done : done + n]
            done += size
    return mixed(out)


def blocks(raw: np.ndarray, starts: np.ndarray, often: np.ndarray | None, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """Key, signature, first string's start, number of strings and the gram's place in the first of each block; starts: of the texts and the end of the last."""
    none = np.zeros(0, np.int64)
    if len(raw) < length:
        return none.astype(np.uint64), none.astype(np.uint64), none, none, none
    h = gram_hashes(raw, gram)
    width = length - gram + 1
    least = (h >> np.uint64(25) << np.uint64(24)) | np.arange(len(h), dtype=np.uint64)
    if often is not None:
        bit = h & np.uint64(FILTER_BITS - 1)
        least |= ((often[bit >> np.uint64(3)] >> (bit & np.uint64(7)).astype(np.uint8)) & np.uint8(1)).astype(np.uint64) << np.uint64(63)
    reach = 1
    while reach * 2 <= width:
        least = np.minimum(least[:-reach], least[reach:])
        reach *= 2
    if width > reach:
        least = np.minimum(least[: len(least) - (width - reach)], least[width - reach :])
    inside = np.zeros(len(raw) + 1, np.int32)
    long_enough = np.diff(starts) >= length
    np.add.at(inside, starts[:-1][long_enough], 1)
    np.add.at(inside, starts[1:][long_enough] - length + 1, -1)
    strings = np.flatnonzero(np.cumsum(inside)[: len(least)])
    if not len(strings):
        return none.astype(np.uint64), none.astype(np.uint64), none, none, none
    anchor = (least[strings] & np.uint64((1 << 24) - 1)).astype(np.int64)
    new = np.ones(len(strings), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (strings[1:] != strings[:-1] + 1)
    first = np.flatnonzero(new)
    begin, count, anchor = strings[first], np.diff(np.append(first, len(strings))), anchor[first]
    end = begin + count - 1 + length
    sign = mixed((anchor - begin).astype(np.uint64) * np.uint64(2 * length) + count.astype(np.uint64), 5)
    for i in range(-(-2 * length // gram)):
        sign = mixed(sign ^ h[np.minimum(begin + i * gram, end - gram)], 6)
    return h[anchor], sign, begin, count, anchor - begin


def pieces(batch: pa.RecordBatch, length: int = LENGTH):
    """Bytes of at most PIECE at a time with the starts of texts in them, the row and the offset of each; a cut text overlaps."""
    raw, starts = utf8(batch.column("text"))
    if len(raw) <= PIECE:
        yield raw, starts, np.arange(len(starts) - 1), np.zeros(len(starts) - 1, np.int64)
        return
    for row, (a, b) in enumerate(zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)):
        for at in range(0, max(1, b - a - length + 1), PIECE):
            part = raw[a + at : min(b, a + at + PIECE + length - 1)]
            yield part, np.array([0, len(part)]), np.array([row]), np.array([at], np.int64)


def frequent(docs: DataFrame, length: int, gram: int) -> np.ndarray:
    """A bit filter of fixed size that holds the frequent keys; each task counts its own in a bounded summary."""

    def count(batches):
        h, n = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for b in slices(batches, limit=SLICE):
            new = np.concatenate([h, *(blocks(raw, starts, None, length, gram)[0] for raw, starts, _, _ in pieces(b, length))])
            weight = np.concatenate([n, np.ones(len(new) - len(h), np.int64)])
            order = np.argsort(new)
            new, weight = new[order], weight[order]
            first = np.flatnonzero(np.concatenate([[True], new[1:] != new[:-1]])) if len(new) else np.zeros(0, np.int64)
            h, n = new[first], np.add.reduceat(weight, first) if len(first) else weight[:0]
            if len(h) > 8 * SUMMARY:
                n = n - np.partition(n, len(n) - SUMMARY - 1)[len(n) - SUMMARY - 1]
                h, n = h[n > 0], n[n > 0]
        keep = n > 1
        yield pa.RecordBatch.from_arrays([pa.array(h[keep].view(np.int64)), pa.array(n[keep])], names=["h", "n"])

    counts = small_batches(docs).select("text").mapInArrow(count, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where(F.col("n") >= LEAST).orderBy(F.desc("n"), "h").limit(FREQUENT)
    h = np.asarray(counts.select("h").toArrow()["h"]).astype(np.int64).view(np.uint64)
    bits = np.zeros(FILTER_BITS >> 3, np.uint8)
    bit = h & np.uint64(FILTER_BITS - 1)
    np.bitwise_or.at(bits, bit >> np.uint64(3), np.uint8(1) << (bit & np.uint64(7)).astype(np.uint8))
    return bits


#: What a row of anchors() says: bytes that are repeated for sure, or a block to be compared with others of its key.
SETTLED, OPEN = 0, 1


def anchors(docs: DataFrame, length: int, gram: int) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(frequent(docs, length, gram))
    names = ["what", "key", "sign", "doc", "tag", "start", "count", "place"]

    def settle(rows: list[tuple[np.ndarray, ...]]):
        """Of equal blocks all but the earliest are settled here."""
        key, sign, doc, tag, start, count, place = map(np.concatenate, zip(*rows, strict=True))
        order = np.lexsort((start, doc, sign, key))
        key, sign, doc, tag, start, count, place = (x[order] for x in (key, sign, doc, tag, start, count, place))
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (sign[1:] != sign[:-1])
        first = np.flatnonzero(new)[np.cumsum(new) - 1]
        settled = (doc != doc[first]) | (start != start[first])
        what = np.where(settled, SETTLED, OPEN).astype(np.int32)
        # settled rows need no partner: their key only spreads them
        key = np.where(settled, mixed(doc.view(np.uint64) ^ start.astype(np.uint64)), key)
        sign = np.where(settled, np.uint64(0), sign).view(np.int64)
        small = (pa.array(x.astype(t)) for x, t in ((start, np.int32), (count, np.int32), (np.where(settled, 0, place), np.int16)))
        return pa.RecordBatch.from_arrays([pa.array(what), pa.array(key.view(np.int64)), pa.array(sign), pa.array(doc), pa.array(tag), *small], names=names)

    def run(batches):
        often, rows, n = shared.value, [], 0
        for b in slices(batches, limit=SLICE):
            docs_, tags = (np.asarray(b.column(c)).astype(np.int64) for c in ("doc", "tag"))
            for raw, starts, row, offset in pieces(b, length):
                key, sign, begin, count, place = blocks(raw, starts, often, length, gram)
                if not len(key):
                    continue
                text = np.searchsorted(starts, begin, "right") - 1
                of = row[text]
                rows.append((key, sign, docs_[of], tags[of], begin - starts[text] + offset[text], count, place))
                n += len(key)
            if n > CHUNK_ROWS:
                yield settle(rows)
                rows, n = [], 0
        if rows:
            yield settle(rows)

    return docs.mapInArrow(run, "what int, key long, sign long, doc long, tag long, start int, count int, place short")


def _runs(starts: np.ndarray, *same: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First place and length of each run of consecutive starts whose other columns agree."""
    new = np.ones(len(starts), bool)
    new[1:] = starts[1:] != starts[:-1] + 1
    for x in same:
        new[1:] |= x[1:] != x[:-1]
    first = np.flatnonzero(new)
    return first, np.diff(np.append(first, len(starts)))


def compared(open_blocks: DataFrame, length: int) -> DataFrame:
    """doc, tag, start, count of strings that blocks under the same key have earlier; sorted suffixes tell."""

    def sort(rows: pa.Table) -> pa.RecordBatch:
        raw, starts = utf8(rows["bytes"].combine_chunks())
        doc, tag, start, count = (np.asarray(rows[c]).astype(np.int64) for c in ("doc", "tag", "start", "count"))
        block = np.repeat(np.arange(len(count)), count)
        into = np.arange(len(block)) - np.repeat(np.cumsum(count) - count, count)
        order, group = ordered(raw, starts[block] + into, length)
        block, into = block[order], into[order]
        place = (doc[block], start[block] + into)
        by = np.lexsort((place[1], place[0], group))
        block, into, group = block[by], into[by], group[by]
        d, s = doc[block], start[block] + into
        first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))[group - group[0]] if len(group) else np.zeros(0, np.int64)
        later = np.flatnonzero((d != d[first]) | (s != s[first]))
        d, t, s = d[later], tag[block[later]], s[later]
        by = np.lexsort((s, t, d))
        d, t, s = d[by], t[by], s[by]
        at, n = _runs(s, d, t)
        return pa.RecordBatch.from_arrays([pa.array(d[at]), pa.array(t[at]), pa.array(s[at].astype(np.int32)), pa.array(n.astype(np.int32))], names=["doc", "tag", "start", "count"])

    def run(batches):
        """Whole keys at a time; rows come sorted by key."""
        held, size = [], 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            size += b.nbytes
            if size < SORT_BYTES:
                continue
            rows = pa.Table.from_batches(held)
            key = np.asarray(rows["key"])
            cut = int(np.searchsorted(key, key[-1]))
            if cut:
                yield sort(rows.slice(0, cut))
                held = rows.slice(cut).combine_chunks().to_batches()
                size = sum(x.nbytes for x in held)
        if held:
            yield sort(pa.Table.from_batches(held))

    return open_blocks.repartition("key").sortWithinPartitions("key").mapInArrow(run, "doc long, tag long, start int, count int")


def split_block(raw: bytes, key: int, start: int, count: int, place: int, length: int, core: int = CORE):
    """Key, start and count of the parts of a block whose first string has the gram at `place`.

    A part has the strings with the gram at `core` places in a row, counted
    from a multiple of it; all of them hold the same bytes from the least such
    place to what the last string's end leaves, and these make the part's key.
    """
    for part in range((place - count + 1) // core, place // core + 1):
        last, first = max(place - count + 1, part * core), min(place, part * core + core - 1)  # the gram's places in the part's last and first string
        begin = start + place - part * core
        common = raw[begin : begin + length - core + 1]
        yield xxhash.xxh64_intdigest(common, (key + part) & _MASK) - (1 << 63), start + place - first, first - last + 1


def _bytes_of(joined: DataFrame, length: int) -> DataFrame:
    """The bytes of each open block of each text, and of each part of it under a hot key."""

    def run(batches):
        for b in slices(batches, "packed", SLICE):
            out = {k: [] for k in ("key", "doc", "tag", "start", "count", "bytes")}
            columns = (b.column(c).to_pylist() for c in ("doc", "tag", "open"))
            for raw, doc, tag, found in zip(unpacked(b.column("packed")), *columns, strict=True):
                for block in found:
                    whole = block["key"], block["start"], block["count"]
                    for key, start, count in split_block(raw, *whole, block["place"], length) if block["hot"] else (whole,):
                        for column, value in zip(out.values(), (key, doc, tag, start, count, raw[start : start + count + length - 1]), strict=True):
                            column.append(value)
            types = {"key": pa.int64(), "doc": pa.int64(), "tag": pa.int64(), "start": pa.int32(), "count": pa.int32(), "bytes": pa.binary()}
            yield pa.RecordBatch.from_arrays([pa.array(v, types[k]) for k, v in out.items()], names=list(out))

    return joined.mapInArrow(run, "key long, doc long, tag long, start int, count int, bytes binary")


def kept_bytes(raw: bytes, ranges: list[tuple[int, int]], length: int) -> tuple[bytes, int, int]:
    """What is left of the text without the strings in ranges (start, count), how much went, and in how many runs."""
    n_removed = n_spans = at = 0
    left = []
    end = -1
    for start, count in sorted(ranges):
        stop = start + count - 1 + length
        if start > end:
            n_spans += 1
            left.append(raw[at:start])
            n_removed += stop - start
        elif stop > end:
            n_removed += stop - end
        end = at = max(end, stop)
    left.append(raw[at:])
    return b"".join(left), n_removed, n_spans


def deduplicated(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, carry: bool = False, hot_rows: int = HOT_ROWS) -> DataFrame:
    """Every document without the bytes covered by a string of `length` bytes that starts earlier too.

    Earlier: in a smaller doc_id, or before in the same document; strings are
    of one text, overlap, and are judged on the input.  Returns doc_id,
    n_bytes, n_removed, n_spans (maximal removed runs) and kept_sha256; with
    carry also `kept`, the text that is left (a character cut in two goes whole;
    a null text stays null), and `row`, a struct of the document's other
    columns.  A null text counts as empty, and one shorter
    than `length` stays.  A null id comes before all others.  Rows that repeat
    an id are at the same place: neither is earlier at equal starts.  An empty
    table gives no rows.
    """
    repeated = bool(docs.where(F.col("doc_id").isNotNull()).groupBy("doc_id").count().where("count > 1").limit(1).count()) or docs.where(F.col("doc_id").isNull()).limit(2).count() > 1
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    tag = F.xxhash64(text) if repeated else F.lit(0).cast("long")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("doc"), tag.alias("tag"), text.alias("text"), *([F.struct(F.col("text").isNull().alias("was_null"), F.struct(*(c for c in docs.columns if c != "text")).alias("row")).alias("carried")] if carry else []))

    carried = ["carried"] * carry
    found = anchors(rows.select("doc", "tag", "text"), length, gram)
    key, block = W.partitionBy("what", "key"), W.partitionBy("what", "key", "sign")
    found = found.withColumns({"low": F.min("sign").over(key), "high": F.max("sign").over(key), "hot": F.count("*").over(key) > hot_rows})
    found = found.withColumn("first", F.min(F.struct("doc", "start")).over(block))
    settled = (F.col("what") == SETTLED) | (F.struct("doc", "start") > F.col("first"))
    found = found.where(settled | (F.col("low") != F.col("high"))).withColumn("settled", settled)
    place = F.struct("start", "count")
    of_doc = checkpointed(found.groupBy("doc", "tag").agg(F.collect_list(F.when(F.col("settled"), place)).alias("settled"), F.collect_list(F.when(~F.col("settled"), F.struct("key", "start", "count", "place", "hot"))).alias("open")))

    # both joins read one shuffle of the texts: the columns are alike, and those joined on never null
    whole = packed(rows).withColumns({"doc": F.coalesce("doc", F.lit(0)), "tag": F.coalesce("tag", F.lit(0))}).repartition(*_width(rows), "doc", "tag")
    opened = whole.join(of_doc.where(F.size("open") > 0).select("doc", "tag", "open"), ["doc", "tag"])
    later = compared(_bytes_of(opened, length), length).groupBy("doc", "tag").agg(F.collect_list(place).alias("later"))
    joined = whole.join(of_doc.select("doc", "tag", "settled"), ["doc", "tag"], "left").join(later, ["doc", "tag"], "left")
    ranges = F.concat(F.coalesce("settled", F.array()), F.coalesce("later", F.array()))
    joined = joined.select("doc_id", "packed", F.transform(ranges, lambda r: r["start"]).alias("starts"), F.transform(ranges, lambda r: r["count"]).alias("counts"), *carried)

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            out: dict[str, list] = {k: [] for k in ("n_bytes", "n_removed", "n_spans", "kept_sha256", "kept")}
            for raw, starts, counts in zip(unpacked(batch.column("packed")), batch.column("starts").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                kept, removed, spans = kept_bytes(raw, list(zip(starts, counts, strict=True)), length)
                for k, v in (("n_bytes", len(raw)), ("n_removed", removed), ("n_spans", spans), ("kept_sha256", hashlib.sha256(kept).hexdigest())):
                    out[k].append(v)
                if carry:
                    out["kept"].append(kept.decode("utf-8", "ignore"))
            return out | {c: batch.column(c) for c in ["doc_id", *carried]}

        return work

    kinds = dict(joined.dtypes)
    schema = ", ".join(["doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string", *["kept string"] * carry, *(f"{c} {kinds[c]}" for c in carried)])
    out = by_slice(joined, make, schema, "packed", SLICE >> 1)
    if carry:
        out = out.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", F.when(F.col("carried.was_null"), F.lit(None)).otherwise(F.col("kept")).alias("kept"), F.col("carried.row").alias("row"))
    return out


def _width(df: DataFrame) -> list[int]:
    """The session's number of shuffle partitions, so that both joins can use one shuffle of the texts."""
    return [int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))]
