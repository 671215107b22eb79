"""Document fingerprints by prefix polynomial hashes.

A text's modular prefix array answers in constant time whether two spans are
equal, and by binary search how far two texts agree from given places on.  The
fingerprint is the hash of the whole; the likeness of two texts is the share of
the longer one that their longest common beginning and ending cover.  That
falls with the first edit near each end, so the covered share goes with it: of
the longer text, what lies in any passage of SPAN code points or more that the
other has at any place, found by the hashes of all spans.

Each document also meets its neighbour in descending order of ids: rows are
dealt to ranges of ids, sorted there, and the first row of each range goes to
the range before it too, so that one shuffle of the texts suffices.  An id on
very many rows is parted further.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from idlink.llm.common import packed, slices, small_batches, unpacked

#: Moduli and bases of the two hashes.
MODULI, BASES = (2147483647, 2147483629), (1103515245, 1297531781)
#: Text bytes of a range of ids, about, where the table is large.
RANGE_BYTES = 64 << 20
#: Code points of the shortest passage that counts as shared at any place.
SPAN = 32
#: No hash of a span: those have 62 bits.
_NONE = np.uint64((1 << 64) - 1)
_FIRST = -(1 << 63)
_tables = {sign: [np.ones(1, np.uint64) for _ in MODULI] for sign in (1, -1)}


def _powers(which: int, n: int, sign: int = 1) -> np.ndarray:
    """The first n powers of the base, or of its inverse."""
    table, m = _tables[sign][which], MODULI[which]
    while len(table) < n:
        table = np.concatenate([table, table * np.uint64(pow(BASES[which], sign * len(table), m)) % np.uint64(m)])
    _tables[sign][which] = table
    return table[:n]


class Prefixes:
    """Prefix arrays of a text, one a modulus: entry i is the hash of the first i code points."""

    def __init__(self, text: str, like: Prefixes | None = None, agreed: int = 0):
        """like: another text's arrays, of which the first `agreed` entries hold here too."""
        codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")
        self.n = len(codes)
        self.arrays = []
        for which, m in enumerate(MODULI):
            own = np.zeros(self.n + 1, np.uint64)
            if like is not None:
                own[: agreed + 1] = like.arrays[which][: agreed + 1]
            terms = (codes[agreed:].astype(np.uint64) + np.uint64(1)) * _powers(which, self.n)[agreed:] % np.uint64(m)
            own[agreed + 1 :] = (np.cumsum(terms, dtype=np.uint64) + own[agreed]) % np.uint64(m)
            self.arrays.append(own)
        self._spans: np.ndarray | None = None
        self._held: tuple[np.ndarray, np.uint64, np.ndarray] | None = None

    def same(self, i: int, other: Prefixes, j: int, n: int) -> bool:
        """Whether n code points from i on here are those from j on in the other text."""
        for which, m in enumerate(MODULI):
            a, b = self.arrays[which], other.arrays[which]
            here, there = (int(a[i + n]) - int(a[i])) % m, (int(b[j + n]) - int(b[j])) % m
            shift = pow(BASES[which], abs(i - j), m)
            if (here * shift - there) % m if j > i else (there * shift - here) % m:
                return False
        return True

    def forward(self, i: int, other: Prefixes, j: int) -> int:
        """How many code points agree from i here and j there on."""
        low, high = 0, min(self.n - i, other.n - j)
        while low < high:
            middle = (low + high + 1) // 2
            low, high = (middle, high) if self.same(i, other, j, middle) else (low, middle - 1)
        return low

    def backward(self, i: int, other: Prefixes, j: int) -> int:
        """How many code points agree that end before i here and j there."""
        low, high = 0, min(i, j)
        while low < high:
            middle = (low + high + 1) // 2
            low, high = (middle, high) if self.same(i - middle, other, j - middle, middle) else (low, middle - 1)
        return low

    def ends(self, other: Prefixes) -> tuple[int, int]:
        """Code points of the longest common beginning and ending."""
        return self.forward(0, other, 0), self.backward(self.n, other, other.n)

    def likeness(self, other: Prefixes, ends: tuple[int, int] | None = None) -> float:
        longest = max(self.n, other.n)
        if not longest:
            return 1.0
        return min(longest, sum(ends or self.ends(other))) / longest

    def spans(self) -> np.ndarray:
        """A hash of the SPAN code points from each place on, the same wherever they stand."""
        if self._spans is None:
            self._spans = self._hashed(0, self.n)
        return self._spans

    def _hashed(self, start: int, stop: int) -> np.ndarray:
        size = max(stop - start - SPAN + 1, 0)
        key = np.zeros(size, np.uint64)
        if size:
            for which, m in enumerate(MODULI):
                own = self.arrays[which]
                sums = (own[start + SPAN : stop + 1] + np.uint64(m) - own[start : start + size]) % np.uint64(m)
                key = (key << np.uint64(31)) | (sums * _powers(which, start + size, -1)[start:] % np.uint64(m))
        return key

    def spans_of(self, begin: Prefixes, n: int, end: Prefixes) -> None:
        """Take over the spans of two texts whose beginnings, n code points of the first, make up this one."""
        first, last = begin.spans()[: max(n - SPAN + 1, 0)], end.spans()[: max(self.n - n - SPAN + 1, 0)]
        seam = self._hashed(len(first), self.n - len(last))
        self._spans = np.concatenate([first, seam, last])

    def has(self, spans: np.ndarray) -> np.ndarray:
        """Which of the spans this text has: a hash table, and a list of those whose place another took."""
        if self._held is None:
            own = self.spans()
            mask = np.uint64((2 << len(own).bit_length()) - 1)
            table = np.full(int(mask) + 1, _NONE, np.uint64)
            table[own & mask] = own
            self._held = table, mask, own[table[own & mask] != own]
        table, mask, displaced = self._held
        found = table[spans & mask]
        hit = found == spans
        open_ = np.flatnonzero(~hit & (found != _NONE)) if len(displaced) else []
        if len(open_):
            hit[open_] = np.isin(spans[open_], displaced)
        return hit

    def _shared(self, hit: np.ndarray, ends: tuple[int, int]) -> int:
        """How many code points the spans that start at the hits, the beginning and the ending cover."""
        change = np.zeros(self.n + 1, np.int64)
        at = np.flatnonzero(hit)
        change[at] += 1
        change[at + SPAN] -= 1
        for start, stop in ((0, ends[0]), (self.n - ends[1], self.n)):
            change[start] += 1
            change[stop] -= 1
        return int(np.count_nonzero(np.cumsum(change)))

    def covered(self, other: Prefixes, ends: tuple[int, int] | None = None) -> float:
        """The share of the longer text in passages that the other has; the lesser of what each text has in common, so that a repeated passage doesn't make a short text like a long one."""
        longest = max(self.n, other.n)
        if not longest:
            return 1.0
        ends = ends or self.ends(other)
        return min(self._shared(other.has(self.spans()), ends), other._shared(self.has(other.spans()), ends)) / longest

    def fingerprint(self) -> str:
        return f"{self.n:x}-" + "".join(f"{int(a[-1]):08x}" for a in self.arrays)


def edited(text: str, following: str) -> str:
    """The last half of the code points replaced by the first as many of the following text."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def dealt(rows: DataFrame, parts: int) -> DataFrame:
    """`rows` (doc_id, text) with bucket and guest, about `parts` buckets that follow each other in descending (id, hash of the text).

    An id that is on more rows than a bucket should have, the null one among
    them, is parted by the hash.  The first row of each bucket is a guest of the
    bucket before, and the very first of the last.  Counts by bucket come to the
    driver, and bounds go to the tasks as arrays of a fixed size.
    """
    places = rows.select(F.coalesce("doc_id", F.lit(_FIRST)).alias("at"), F.xxhash64("text").alias("tie"))
    cuts = places.agg(F.percentile_approx("at", [i / parts for i in range(1, parts)] or [0.5], 10_000)).first()[0] or []
    # an id that is several cuts at once is hot: its rows are parted by as many
    hot, times = np.unique(np.array(cuts, np.int64), return_counts=True)
    parted = rows.sparkSession.sparkContext.broadcast((hot, np.where(times > 1, times, 1)))

    def bucket(at: np.ndarray, tie: np.ndarray) -> np.ndarray:
        """Numbers that grow with (at, tie): an id's own below or between cuts, or one of several of a cut's."""
        hot, times = parted.value
        after = np.searchsorted(hot, at, "left")
        first = np.concatenate([[0], np.cumsum(times + 1)])
        on = np.zeros(len(at), bool)
        if len(hot):
            on = hot[np.minimum(after, len(hot) - 1)] == at
        share = ((tie.astype(np.int64).view(np.uint64) ^ np.uint64(1 << 63)) >> np.uint64(11)).astype(np.float64) / float(1 << 53)
        inside = np.minimum((share * np.append(times, 1)[after]).astype(np.int64), np.append(times, 1)[after] - 1)
        return first[after] + np.where(on, 1 + inside, 0)

    def tops(batches):
        best: dict[int, tuple[int, int]] = {}
        for b in batches:
            at, tie = (np.asarray(b.column(c)).astype(np.int64) for c in ("at", "tie"))
            of = bucket(at, tie)
            order = np.lexsort((tie, at, of))
            last = np.flatnonzero(np.append(of[order][1:] != of[order][:-1], True)) if len(of) else []
            for i in order[last].tolist():
                best[int(of[i])] = max(best.get(int(of[i]), (_FIRST, _FIRST)), (int(at[i]), int(tie[i])))
        yield pa.RecordBatch.from_arrays([pa.array(list(best), pa.int64()), pa.array([v[0] for v in best.values()], pa.int64()), pa.array([v[1] for v in best.values()], pa.int64())], names=["bucket", "at", "tie"])

    heads = places.mapInArrow(tops, "bucket long, at long, tie long").groupBy("bucket").agg(F.max(F.struct("at", "tie")).alias("top")).select("bucket", "top.*").toArrow().sort_by("bucket")
    numbers = np.asarray(heads["bucket"]).astype(np.int64)
    taken = rows.sparkSession.sparkContext.broadcast((numbers, np.asarray(heads["at"]).astype(np.int64), np.asarray(heads["tie"]).astype(np.int64), np.roll(numbers, -1)))
    names = ["doc_id", "at", "tie", "text", "bucket", "guest"]

    def deal(batches):
        numbers, top_at, top_tie, above = taken.value
        for b in batches:
            if not b.num_rows:
                continue
            at, tie = (np.asarray(b.column(c)).astype(np.int64) for c in ("at", "tie"))
            of = bucket(at, tie)
            k = np.searchsorted(numbers, of)
            for rows_, bucket_, guest in ((np.arange(len(at)), of, 0), (np.flatnonzero((top_at[k] == at) & (top_tie[k] == tie)), above[k], 1)):
                if len(rows_):
                    part = b.take(pa.array(rows_))
                    yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names[:4]), pa.array(bucket_[rows_]), pa.array(np.full(len(rows_), guest, np.int32))], names=names)

    whole = small_batches(rows).select("doc_id", F.coalesce("doc_id", F.lit(_FIRST)).alias("at"), F.xxhash64("text").alias("tie"), "text")
    return whole.mapInArrow(deal, "doc_id long, at long, tie long, text string, bucket long, guest int")


def fingerprinted(docs: DataFrame, ranges: int | None = None) -> DataFrame:
    """Fingerprints of every text and of its edited form, and how like they and the next text's are.

    A text's fingerprint is its prefix arrays; the columns `fingerprint` and
    `edited_fingerprint` hold their digest (the length and both last entries),
    and likeness compares the arrays.  The next document is the one of the next
    smaller id, after the last the first.  A null text counts as empty; a null
    id comes after all others; rows that repeat an id are taken in the order of
    a hash of their texts.  Texts of any length are read whole.  Equal texts
    have equal fingerprints, and two empty ones a likeness and covered share of
    1.  Other columns are ignored; an empty table gives no rows.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = ranges or max(4 * int(spark.conf.get("spark.sql.shuffle.partitions")), size // RANGE_BYTES)
    lined = packed(dealt(rows, parts)).repartition(parts, "bucket").sortWithinPartitions("bucket", "guest", F.desc("at"), F.desc("tie"), "packed")

    def run(batches):
        held = None
        for b in slices(batches, "packed", 1 << 20):
            out = {k: [] for k in ("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next", "covered_edited", "covered_next")}
            for doc_id, text, bucket, guest in zip(b.column("doc_id").to_pylist(), unpacked(b.column("packed")), b.column("bucket").to_pylist(), b.column("guest").to_pylist(), strict=True):
                text, prefixes = text.decode("utf-8", "surrogatepass"), None
                if held is not None and held[2] == bucket:
                    own_id, own_text, _, own = held
                    prefixes = Prefixes(text)
                    changed = edited(own_text, text)
                    other = Prefixes(changed, own, len(own_text) - len(own_text) // 2)
                    other.spans_of(own, len(own_text) - len(own_text) // 2, prefixes)
                    ends, next_ends = own.ends(other), own.ends(prefixes)
                    values = (own_id, len(own_text), hashlib.sha256(changed.encode("utf-8", "surrogatepass")).hexdigest(), own.fingerprint(), other.fingerprint(), own.likeness(other, ends), own.likeness(prefixes, next_ends), own.covered(other, ends), own.covered(prefixes, next_ends))
                    for k, v in zip(out, values, strict=True):
                        out[k].append(v)
                held = None if guest else (doc_id, text, bucket, prefixes or Prefixes(text))
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out.values(), (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.float64(), pa.float64()), strict=True)], names=list(out))

    return lined.mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, covered_edited double, covered_next double")
