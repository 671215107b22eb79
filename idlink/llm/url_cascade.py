"""URL filters by a cascade of Bloom filters.

A rule is a host with a path prefix; the keys of a url are the hosts above its
own with the beginnings of its path, of such lengths as rules have.  For each
list of rules a cascade is built over all keys of the corpus: level 0 holds the
listed keys, level 1 the other keys that level 0 takes for listed, level 2 the
listed keys that level 1 takes for those, and so on until none is taken
wrongly.  For every key of the corpus the first level that lacks it then tells
exactly whether it is listed, without a join.

A level has a bounded number of bits.  Where the keys need more, keys are dealt
to shards by a hash and each shard has a cascade of its own; the pages' keys
then go to the tasks of their shards, each of which loads one at a time.
"""

from __future__ import annotations

import re
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from idlink.llm.common import checkpointed

#: Bits a key at each level, hashes a key, and about the most bits of a level of one shard.
BITS, HASHES, MOST_BITS = 12, 5, 1 << 27
#: The share of keys that a level takes wrongly, as reckoned for the number of shards; it is a few thousandths.
WRONGLY = 0.01
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Both empty for a null url or one without `://`."""
    url = F.coalesce(url, F.lit(""))
    shape = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    return F.translate(F.regexp_extract(url, shape, 1), UPPER, LOWER), F.regexp_extract(url, shape, 2)


def parted(rule: str) -> tuple[str, str]:
    host, slash, path = rule.partition("/")
    return host, slash + path


def keys(host: Column, path: Column, rules: Iterable[str]) -> Column:
    """The url's keys that could be rules: the longest first, then the one of the longest host."""
    labels = F.split(host, r"\.")
    depths = sorted({parted(r)[0].count(".") + 1 for r in rules}, reverse=True)
    lengths = sorted({len(parted(r)[1]) for r in rules}, reverse=True)
    made = [
        F.when((F.size(labels) >= d) & (F.char_length(path) >= n) & (host != ""), F.struct((-F.char_length(key)).alias("order"), F.lit(-d).alias("depth"), key.alias("key")))
        for d in depths
        for n in lengths
        for key in [F.concat(F.substring_index(host, ".", -d), F.substring(path, 1, n))]
    ]
    if not made:
        return F.array().cast("array<string>")
    return F.transform(F.array_sort(F.array_compact(F.array(*made))), lambda k: k["key"])


def _hashes(key: Column) -> list[Column]:
    return [F.xxhash64(F.lit(101), key), F.xxhash64(F.lit(202), key)]


def _places(first: np.ndarray, second: np.ndarray, level: int, bits: int) -> list[np.ndarray]:
    step = second.view(np.uint64) | np.uint64(1)
    base = first.view(np.uint64) + np.uint64(level + 1) * (step >> np.uint64(7))
    return [(base + np.uint64(i) * step) % np.uint64(bits) for i in range(HASHES)]


class Cascade:
    """Levels of bits, level 0 for the listed keys."""

    def __init__(self, levels: list[tuple[int, np.ndarray]]):
        self.levels = levels

    def has(self, first: np.ndarray, second: np.ndarray) -> np.ndarray:
        """Which of the hashed keys are listed."""
        listed, left = np.zeros(len(first), bool), np.arange(len(first))
        for depth, level in enumerate(self.levels):
            left = left[in_level(level, depth, first[left], second[left])]
            listed[left] = depth % 2 == 0
        return listed


def in_level(level: tuple[int, np.ndarray], depth: int, first: np.ndarray, second: np.ndarray) -> np.ndarray:
    bits, words = level
    found = np.ones(len(first), bool)
    for place in _places(first, second, depth, bits):
        found &= (words[place >> np.uint64(3)] >> (place & np.uint64(7)).astype(np.uint8)) & np.uint8(1) == 1
    return found


def _level(hashed: DataFrame, depth: int, n: int) -> tuple[int, np.ndarray]:
    """The bits of n hashed keys; each task sets its own, and words of 64 bits are joined before they come together."""
    bits = max(64, BITS * n)

    def set_bits(batches):
        octets = np.zeros(-(-bits // 64) * 8, np.uint8)
        for b in batches:
            first, second = (np.asarray(b.column(c)).astype(np.int64) for c in ("first", "second"))
            for place in _places(first, second, depth, bits):
                np.bitwise_or.at(octets, place >> np.uint64(3), np.uint8(1) << (place & np.uint64(7)).astype(np.uint8))
        words = octets.view(np.int64)
        at = np.flatnonzero(words)
        for i in range(0, len(at), 1 << 17):
            part = at[i : i + (1 << 17)]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int64()), pa.array(words[part])], names=["at", "word"])

    rows = hashed.mapInArrow(set_bits, "at long, word long").groupBy("at").agg(F.bit_or("word").alias("word")).toArrow()
    words = np.zeros(-(-bits // 64), np.int64)
    words[np.asarray(rows["at"]).astype(np.int64)] = np.asarray(rows["word"]).astype(np.int64)
    return bits, words.view(np.uint8)


def built(universe: DataFrame, listed: DataFrame, most_levels: int = 40) -> Cascade:
    """The cascade of the keys in `listed` over those in `universe` (both: key string, distinct).

    RuntimeError is raised where `most_levels` come before every key is told apart.
    """
    hashed = lambda df: df.select("key", *(h.alias(n) for h, n in zip(_hashes(F.col("key")), ("first", "second"), strict=True)))
    inside, outside, levels = hashed(listed), None, []
    for depth in range(most_levels):
        taken = inside if depth % 2 == 0 else outside
        n = taken.count()
        if not n:
            break
        level = _level(taken, depth, n)
        levels.append(level)
        tested = hashed(universe) if depth == 0 else outside if depth % 2 == 0 else inside

        def wrongly(batches, level=level, depth=depth):
            for b in batches:
                yield b.filter(pa.array(in_level(level, depth, np.asarray(b.column("first")).astype(np.int64), np.asarray(b.column("second")).astype(np.int64))))

        passed = tested.mapInArrow(wrongly, tested.schema)
        if depth == 0:
            passed = passed.join(listed, "key", "left_anti")
        passed = checkpointed(passed)
        inside, outside = (inside, passed) if depth % 2 == 0 else (passed, outside)
    else:
        raise RuntimeError(f"keys are still mistaken after {most_levels} levels")
    return Cascade(levels)


def _shard(key: Column, shards: int) -> Column:
    return F.pmod(F.xxhash64(F.lit(303), key), F.lit(shards)).cast("int")


def sharded(universe: DataFrame, listed: DataFrame, shards: int) -> list[Broadcast]:
    """A cascade for the keys of each shard; a task gets those that it asks for."""
    context, out = universe.sparkSession.sparkContext, []
    for shard in range(shards):
        part = (df.where(_shard(F.col("key"), shards) == shard) if shards > 1 else df for df in (universe, listed))
        out.append(context.broadcast(built(*part)))
    return out


def shards_of(universe: DataFrame, listed: DataFrame) -> int:
    """How many shards keep a level's bits near MOST_BITS: of the listed keys, or of those taken for listed."""
    most = max(listed.count(), WRONGLY * universe.count())
    return max(1, int(-(-BITS * most // MOST_BITS)))


def judged(pages: DataFrame, block: list[str], allow: list[str], otherwise: str = "allow") -> DataFrame:
    """page_id, host, path, the longest rule that fits (else null) and the verdict of every page.

    pages: page_id long, url string; other columns are ignored.  A null url, or
    one without `://`, has an empty host and path, and no rule fits it; where
    no rule fits the verdict is `otherwise`.  A rule in both lists allows.
    Urls of any length are read whole.  Repeated rows give repeated verdicts,
    an empty table none.
    """
    for rule in [*block, *allow]:
        if not re.match(r"[^/]+(/.*)?$", rule, re.S):
            raise ValueError(f"no host in the rule {rule!r}")
    spark, rules = pages.sparkSession, [*block, *allow]
    host, path = host_and_path(F.col("url").cast("string"))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), host.alias("host"), path.alias("path")).withColumn("keys", keys(F.col("host"), F.col("path"), rules))
    universe = checkpointed(rows.select(F.explode("keys").alias("key")).distinct())
    names = ("allow", "block")
    frames = [spark.createDataFrame([(k,) for k in sorted(set(one))], "key string") for one in (allow, block)]
    shards = max(shards_of(universe, frame) for frame in frames)
    lists = [sharded(universe, frame, shards) for frame in frames]
    if shards > 1:
        return _by_shard(rows, lists, names, shards, otherwise)
    hashed = rows.withColumns({"first": F.transform("keys", lambda k: _hashes(k)[0]), "second": F.transform("keys", lambda k: _hashes(k)[1])})

    def judge(batches):
        cascades = [one[0].value for one in lists]
        for b in batches:
            of, starts = b.column("keys"), np.zeros(b.num_rows + 1, np.int64)
            starts[1:] = np.cumsum(np.asarray(pc.list_value_length(of)))
            first, second = (np.asarray(pc.list_flatten(b.column(c))).astype(np.int64) for c in ("first", "second"))
            flat, verdicts = pc.list_flatten(of), _verdicts(cascades, first, second)
            hit = np.flatnonzero(verdicts)
            row, at = np.unique(np.searchsorted(starts, hit, "right") - 1, return_index=True)
            rule, verdict = [None] * b.num_rows, [otherwise] * b.num_rows
            for r, k in zip(row.tolist(), hit[at].tolist(), strict=True):
                rule[r], verdict[r] = flat[k].as_py(), names[verdicts[k] - 1]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("host"), b.column("path"), pa.array(rule, pa.string()), pa.array(verdict, pa.string())], names=["page_id", "host", "path", "rule", "verdict"])

    return hashed.mapInArrow(judge, "page_id long, host string, path string, rule string, verdict string")


def _verdicts(cascades: list[Cascade], first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """1 and up for the first cascade that lists the key, 0 for none."""
    out = np.zeros(len(first), np.int8)
    for i, cascade in enumerate(cascades, 1):
        out[(out == 0) & cascade.has(first, second)] = i
    return out


def _by_shard(rows: DataFrame, lists: list[list[Broadcast]], names: tuple[str, ...], shards: int, otherwise: str) -> DataFrame:
    """judged() where each key is asked of its shard's cascades; only keys that are listed come back to their pages."""
    rows = checkpointed(rows.withColumn("row", F.monotonically_increasing_id()))
    asked = rows.select("row", F.posexplode("keys").alias("at", "key"))
    asked = asked.select("row", "at", "key", _shard(F.col("key"), shards).alias("shard"), *(h.alias(n) for h, n in zip(_hashes(F.col("key")), ("first", "second"), strict=True)))
    # a shard's keys may go to several tasks: the row's number parts them too
    spread = asked.repartition("shard", F.pmod("row", F.lit(64))).sortWithinPartitions("shard")

    def ask(batches):
        held, cascades = None, []
        for b in batches:
            shard = np.asarray(b.column("shard"))
            for one in np.unique(shard).tolist():
                if one != held:
                    held, cascades = one, [of[one].value for of in lists]
                part = b.filter(pa.array(shard == one))
                found = _verdicts(cascades, *(np.asarray(part.column(c)).astype(np.int64) for c in ("first", "second")))
                kept = part.append_column("verdict", pa.array(found)).filter(pa.array(found > 0))
                yield kept.select(["row", "at", "key", "verdict"])

    hits = spread.mapInArrow(ask, "row long, at int, key string, verdict byte")
    best = hits.groupBy("row").agg(F.min(F.struct("at", "key", "verdict")).alias("best"))
    verdict = F.when(F.col("best.verdict") == 1, names[0]).when(F.col("best.verdict") == 2, names[1]).otherwise(otherwise)
    return rows.join(best, "row", "left").select("page_id", "host", "path", F.col("best.key").alias("rule"), verdict.alias("verdict"))
