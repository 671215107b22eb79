"""N-gram Jaccard join: prefix filtering, rare shingles first.

Texts of equal shingle sets are one node.  Each node's shingles are put in one
global order (those frequent in the corpus last, by their counts), and only
the first few are joined on: two sets similar enough share one of these.
Candidates pass the length, positional and suffix filters, and each pair is
verified once by its whole sets.

Groups of near copies never expand into all pairs: a first round compares the
nodes of a prefix shingle to its shortest one, and a second round compares
what is then still apart, so that every link between components is looked at.
There a shingle's nodes meet by ranges of their size, and those of a common
shingle are dealt to salts: the shorter of a pair has one, the longer comes to
each, so that no key holds more than about SALT_ROWS shorter ones.

"Rare first" holds among the shingles counted as frequent; all others tie and
go by their hash.  The suffix filter bounds the overlap of two sets by their
counts in ranges of the hash, in place of parting them at a probe.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from idlink.llm.common import by_slice, checkpointed, sifted, slices, texts, unpacked
from idlink.llm.components import components
from idlink.llm.hashed_words import mixed, shingle_sets

SLICE = 1 << 20
#: Shingles that a task's summary of frequent ones holds, and those that all tasks keep together.
SUMMARY, FREQUENT = 40_000, 100_000
#: Nodes of a frequent shingle that one task compares at most, about.
SALT_ROWS = 2_000
#: Ranges of hashes whose sizes bound the overlap of two sets: a power of two, half the set's size or so.
LEAST_RANGES, MOST_RANGES = 16, 1 << 15


def frequent(docs: DataFrame, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of frequent shingles and in how many texts they were counted.

    Each task keeps counters for SUMMARY shingles, lowering all alike when they
    run over, so that none in more than one in SUMMARY of its rows is missed;
    the sums of all tasks are cut to FREQUENT.  The order of shingles depends
    on this, the result doesn't.
    """

    def count(batches):
        h, n = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for b in slices(batches, limit=SLICE):
            new = np.concatenate([h, *shingle_sets(b.column("text"), size)])
            weight = np.concatenate([n, np.ones(len(new) - len(h), np.int64)])
            order = np.argsort(new)
            new, weight = new[order], weight[order]
            first = np.flatnonzero(np.concatenate([[True], new[1:] != new[:-1]])) if len(new) else np.zeros(0, np.int64)
            h, n = new[first], np.add.reduceat(weight, first) if len(first) else weight[:0]
            if len(h) > SUMMARY:
                n = n - np.partition(n, len(n) - SUMMARY - 1)[len(n) - SUMMARY - 1]
                h, n = h[n > 0], n[n > 0]
        keep = n > 1
        yield pa.RecordBatch.from_arrays([pa.array(h[keep].view(np.int64)), pa.array(n[keep])], names=["h", "n"])

    counts = docs.select("text").mapInArrow(count, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "h").limit(FREQUENT)
    rows = counts.toArrow()
    h, n = np.asarray(rows["h"]).astype(np.int64).view(np.uint64), np.asarray(rows["n"]).astype(np.int64)
    order = np.argsort(h)
    return h[order], n[order]


def nodes(docs: DataFrame, size: int, percent: int) -> DataFrame:
    """doc_id, n, the set's two signatures, sizes by hash range, and the prefix: hashes and salts, rarest first."""
    shared = docs.sparkSession.sparkContext.broadcast(frequent(docs, size))

    def make():
        often, times = shared.value

        def work(batch: pa.RecordBatch) -> dict:
            out: dict[str, list] = {k: [] for k in ("n", "sig1", "sig2", "ranges", "sketch", "prefix", "salts")}
            ids = batch.column("doc_id").to_pylist()
            for doc_id, h in zip(ids, shingle_sets(batch.column("text"), size), strict=True):
                n = len(h)
                count = np.zeros(n, np.int64)
                if len(often) and n:
                    at = np.minimum(np.searchsorted(often, h), len(often) - 1)
                    count = np.where(often[at] == h, times[at], 0)
                order = np.lexsort((h, count))[: n - (percent * n + 99) // 100 + 1] if n else np.zeros(0, np.int64)
                out["n"].append(n)
                out["sig1"].append(int(mixed(h, 11).sum().view(np.int64)) if n else 0)
                out["sig2"].append(int(mixed(h, 13).sum().view(np.int64)) if n else 0)
                out["ranges"].append(by_range(h))
                out["sketch"].append(np.bincount((h >> np.uint64(58)).astype(np.int64), minlength=64).clip(max=127).astype(np.int8))
                out["prefix"].append(h[order].view(np.int64))
                parts = -(-count[order] // SALT_ROWS)
                out["salts"].append(np.where(parts > 1, (doc_id or 0) * 2654435761 % 1_000_003 % np.maximum(1, np.minimum(parts, 32000)), -1).astype(np.int16))
            return out | {c: batch.column(c) for c in ("doc_id", "tag")}

        return work

    return by_slice(docs, make, "doc_id long, tag long, n int, sig1 long, sig2 long, ranges binary, sketch array<tinyint>, prefix array<long>, salts array<smallint>")


def _overlap(percent: int, a, b):
    """The least overlap of two linked sets of these sizes."""
    return F.floor(((a + b) * percent + (99 + percent)) / F.lit(100 + percent) + F.lit(1e-9)).cast("int")


def band(n, percent: int):
    """The range of set sizes that n is in: of two sizes similar enough, the larger is in the same or the next."""
    if percent >= 100:
        return n.cast("int")
    return F.floor(F.ln(n.cast("double")) / (float(np.log(100 / percent)) * 1.001)).cast("int")


def by_range(h: np.ndarray) -> bytes:
    """How many hashes fall in each range, 255 for that or more."""
    bits = (min(MOST_RANGES, max(LEAST_RANGES, len(h) // 2)) - 1).bit_length()
    return np.bincount((h >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits).clip(max=255).astype(np.uint8).tobytes()


def most_common(x: bytes, y: bytes) -> int:
    """The most that two sets can have in common, by what they have in each range."""
    a, b = (np.frombuffer(z, np.uint8).astype(np.int64) for z in (x, y))
    if (a == 255).any() or (b == 255).any():
        return 1 << 62
    while len(a) > len(b):
        a = a.reshape(-1, 2).sum(1)
    while len(b) > len(a):
        b = b.reshape(-1, 2).sum(1)
    return int(np.minimum(a, b).sum())


def _filtered(pairs: DataFrame, info: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) that the length filter and the suffix filter (overlap by hash range) let pass."""
    pairs = checkpointed(pairs)
    info = sifted(info.select("doc_id", "n", "ranges"), pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct(), "doc_id")
    side = lambda c: info.select(F.col("doc_id").alias(c), F.col("n").alias(f"n_{c}"), F.col("ranges").alias(f"r_{c}"))
    both = pairs.join(side("a"), "a").join(side("b"), "b").where(100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b"))

    def run(batches):
        for b in slices(slices(batches, "r_a", SLICE), "r_b", SLICE):
            n, x, y = (np.asarray(b.column("n_a")).astype(np.int64) + np.asarray(b.column("n_b"))), b.column("r_a").to_pylist(), b.column("r_b").to_pylist()
            least = -(-n * percent // (100 + percent))
            keep = [most_common(i, j) >= k for i, j, k in zip(x, y, least.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b")], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(run, "a long, b long").distinct()


def verified(pairs: DataFrame, docs: DataFrame, size: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose texts' whole sets are similar enough."""
    wanted = checkpointed(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct())
    chosen = sifted(docs.select("doc_id", "text"), wanted, "doc_id")
    both = pairs.join(chosen.select(F.col("doc_id").alias("b"), F.col("packed").alias("packed_b")), "b").join(chosen.select(F.col("doc_id").alias("a"), "packed"), "a")

    def check(batches):
        for b in slices(batches, "packed", SLICE):
            for b in slices([b], "packed_b", SLICE):
                left, right = (shingle_sets(pa.array(unpacked(b.column(c)), pa.binary()), size) for c in ("packed", "packed_b"))
                yes = []
                for x, y in zip(left, right, strict=True):
                    common = len(x) + len(y) - len(np.unique(np.concatenate([x, y])))
                    yes.append(bool(common) and 100 * common >= percent * (len(x) + len(y) - common))
                yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b")], names=["a", "b"]).filter(pa.array(yes, pa.bool_()))

    return both.mapInArrow(check, "a long, b long").distinct()


def linked(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, tag (a hash of the text), n_shingles and component_id of every document.

    Words are runs of bytes other than ASCII blanks, A-Z lower-cased; a set is
    a text's distinct shingles of `size` words, of fewer words the whole
    sequence.  Two documents link at a Jaccard similarity of percent / 100 or
    more; component_id is the smallest doc_id reachable.  A null or wordless
    text has no shingle and links with nothing; nor does a row without an id,
    whose component is null.  Rows that repeat an id are judged each by its own
    text; texts of any length by all of their shingles.  Other columns are
    ignored; an empty table gives no rows.
    """
    docs = texts(docs).withColumn("tag", F.xxhash64("text"))
    every = checkpointed(nodes(docs, size, percent))
    usable = every.where((F.col("n") > 0) & F.col("doc_id").isNotNull())
    sets = usable.groupBy("sig1", "sig2", "n").agg(F.min("doc_id").alias("doc_id"), F.min_by(F.struct("ranges", "sketch", "prefix", "salts"), "doc_id").alias("of")).select("sig1", "sig2", "n", "doc_id", "of.*")
    sets = checkpointed(sets)
    info = sets.select("doc_id", "n", "ranges")

    posed = sets.select("doc_id", "n", F.posexplode(F.arrays_zip("prefix", "salts")).alias("at", "token")).select(F.col("token.prefix").alias("h"), F.col("token.salts").alias("salt"), "at", "n", "doc_id")
    bucket = W.partitionBy("h", "salt")
    index_at = lambda size: size - F.floor((size * (2 * percent) + (99 + percent)) / F.lit(100 + percent) + F.lit(1e-9)) + 1
    leader = F.when(F.col("at") < index_at(F.col("n")), F.struct("n", "doc_id", "at"))
    posed = posed.withColumns({"many": F.count("*").over(bucket), "pivot": F.min(leader).over(bucket)})
    posed = checkpointed(posed.where((F.col("many") > 1) | (F.col("salt") >= 0)))

    n, p = F.col("n"), F.col("pivot")
    possible = lambda n_a, at_a, n_b, at_b: (100 * n_a >= percent * n_b) & (at_a < index_at(n_a)) & (F.least(at_a, at_b) + F.least(n_a - at_a, n_b - at_b) >= _overlap(percent, n_a, n_b))
    first = posed.where((F.col("doc_id") != p["doc_id"]) & possible(p["n"], p["at"], n, F.col("at"))).select(p["doc_id"].alias("a"), F.col("doc_id").alias("b"))
    tops = posed.where("pivot is not null").groupBy("h", "salt").agg(F.first("pivot").alias("pivot"))
    across = tops.join(tops.groupBy("h").agg(F.min("pivot").alias("top"), F.count("*").alias("salts")).where("salts > 1"), "h").select(F.col("top.doc_id").alias("a"), p["doc_id"].alias("b")).where("a != b")
    pairs = checkpointed(_filtered(first.unionByName(across).distinct(), info, percent))
    done = components(verified(pairs, docs, size, percent))
    done = checkpointed(done)

    # what is still apart, by shingles that nodes of two components have in their prefixes
    placed = posed.select("h", "at", "n", "doc_id").join(done.withColumnRenamed("node", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    mixed_up = placed.groupBy("h").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.ceil(F.count("*") / SALT_ROWS).cast("int").alias("parts"))
    placed = checkpointed(placed.join(mixed_up.where("low != high").select("h", "parts"), "h").withColumn("band", band(F.col("n"), percent)))
    sketched = placed.join(sifted(sets.select("doc_id", "sketch"), placed.select("doc_id").distinct(), "doc_id"), "doc_id")
    c = F.col
    x = sketched.withColumn("part", F.pmod(F.xxhash64("doc_id"), c("parts")).cast("int")).alias("x")
    # the longer of a pair is of the shorter's band or of the next
    y = sketched.withColumn("band", F.explode(F.array("band", c("band") - 1))).withColumn("part", F.explode(F.sequence(F.lit(0), c("parts") - 1))).alias("y")
    shorter = (c("x.n") < c("y.n")) | ((c("x.n") == c("y.n")) & (c("x.doc_id") < c("y.doc_id")))
    least = F.aggregate(F.zip_with("x.sketch", "y.sketch", lambda i, j: F.least(i, j).cast("int")), F.lit(0), lambda s, i: s + F.when(i == 127, F.lit(1 << 24)).otherwise(i))
    alike = (c("x.h") == c("y.h")) & (c("x.band") == c("y.band")) & (c("x.part") == c("y.part")) & (c("x.component") != c("y.component")) & shorter & (100 * c("x.n") >= percent * c("y.n")) & (least >= _overlap(percent, c("x.n"), c("y.n")))
    found = x.join(y, alike).groupBy(c("x.doc_id").alias("a"), c("y.doc_id").alias("b"), c("x.n").alias("n_a"), c("y.n").alias("n_b")).agg(F.count("*").alias("common"), F.max(possible(c("x.n"), c("x.at"), c("y.n"), c("y.at"))).alias("ok"))
    # what lies beyond the prefix that ends first can add no more than its set has left
    beyond = lambda n: F.floor(n * percent / 100 + F.lit(1 - 1e-9)) - 1
    apart = found.where(c("ok") & (c("common") + F.greatest(beyond(c("n_a")), beyond(c("n_b"))) >= _overlap(percent, c("n_a"), c("n_b")))).select("a", "b")
    apart = checkpointed(_filtered(apart, info, percent).join(pairs, ["a", "b"], "left_anti"))
    label = lambda name, to: done.select(F.col("node").alias(name), F.col("component").alias(to))
    more = verified(apart, docs, size, percent).join(label("a", "ca"), "a", "left").join(label("b", "cb"), "b", "left").select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b"))
    merged = checkpointed(components(more))
    whole = info.select(F.col("doc_id").alias("node")).join(done, "node", "left").withColumn("component", F.coalesce("component", "node"))
    whole = whole.join(merged.select(F.col("node").alias("component"), F.col("component").alias("merged")), "component", "left").select(F.col("node"), F.coalesce("merged", "component").alias("component"))

    owners = sets.select("sig1", "sig2", "n", F.col("doc_id").alias("node")).join(whole, "node").drop("node")
    rows = every.select("doc_id", "tag", "n", "sig1", "sig2", (F.col("doc_id").isNotNull() & (F.col("n") > 0)).alias("usable"))
    joined = rows.where("usable").join(owners, ["sig1", "sig2", "n"]).select("doc_id", "tag", F.col("n").cast("long").alias("n_shingles"), F.col("component").alias("component_id"))
    return joined.unionByName(rows.where("not usable").select("doc_id", "tag", F.col("n").cast("long").alias("n_shingles"), F.col("doc_id").alias("component_id")))


def one_of_each(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """The rows of `docs`, with all their columns, of the document of smallest id in each group of linked() ones.

    Rows without an id or without words have no group and stay.  Of rows alike
    in id and text the first stays, by the order of their other columns' hash.
    """
    groups = linked(docs, size, percent)
    gone = groups.where("component_id != doc_id").select(F.col("doc_id").alias("__id"), F.col("tag").alias("__tag")).distinct()
    tag = F.xxhash64(F.col("text").cast("string"))
    kept = docs.join(gone, (docs["doc_id"].cast("long") == F.col("__id")) & (tag == F.col("__tag")), "left_anti")
    if not groups.where(F.col("doc_id").isNotNull()).groupBy("doc_id", "tag").count().where("count > 1").limit(1).count():
        return kept
    place = F.row_number().over(W.partitionBy("doc_id", F.xxhash64("text")).orderBy(F.xxhash64(*(F.to_json(F.struct(c)) for c in docs.columns))))
    return kept.withColumn("__place", F.when(F.col("doc_id").isNull(), 1).otherwise(place)).where("__place = 1").drop("__place")
