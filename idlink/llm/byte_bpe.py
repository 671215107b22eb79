"""Byte-level BPE encoding and decoding as a monoid tree reduction.

A text is halved until a leaf is short; leaves are split and encoded directly,
and neighbours are joined by encoding a window around their seam again.  The
window grows until what lies outside provably stays as it is:

* between matches of the split pattern: a match of the left part that ends
  three characters or more before the seam has seen nothing beyond it (the
  pattern looks two characters ahead at most), and once a match of the window
  begins where a match of the right part begins, all later ones are the same;
* between the tokens of one match: a sequence of tokens is the encoding of its
  bytes exactly if each two neighbours are the encoding of theirs, so that the
  two pairs at the window's edges decide.

Decoding concatenates the tokens' bytes up the same kind of tree.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from pathlib import Path

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from idlink.llm.common import by_slice, texts

LEAF_CHARS, LEAF_BYTES, LEAF_IDS = 2048, 32, 4096
#: Characters that a match of the pattern may depend on beyond its end.
LOOKAHEAD = 3
#: Matches whose tokens a worker remembers, and the longest of them in characters.
MEMORY, MEMORY_CHARS = 350_000, 48


class BytePairs:
    """A vocabulary of byte strings by rank, with the pattern that splits texts."""

    def __init__(self, ranks: bytes, pattern: str, leaf_chars: int = LEAF_CHARS, leaf_bytes: int = LEAF_BYTES):
        self.rank = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, filter(None, ranks.splitlines()))}
        self.token = {rank: token for token, rank in self.rank.items()}
        self.split = regex.compile(pattern)
        self.leaf_chars, self.leaf_bytes = max(1, leaf_chars), max(1, leaf_bytes)
        self.known: dict[str, bytes] = {}
        self.pairs: dict[tuple[int, int], bool] = {}

    # tokens within one match

    def merged(self, piece: bytes) -> list[int]:
        """The piece's bytes, the neighbours of least rank merged first, the leftmost of equals."""
        if (whole := self.rank.get(piece)) is not None:
            return [whole]
        n, rank = len(piece), self.rank
        after, before, end = list(range(1, n + 1)), list(range(-1, n - 1)), list(range(1, n + 1))
        heap = [(r, i) for i in range(n - 1) if (r := rank.get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        alive = [True] * n
        while heap:
            r, i = heapq.heappop(heap)
            j = after[i]
            if not alive[i] or j >= n or rank.get(piece[i : end[j]]) != r:
                continue
            end[i], after[i], alive[j] = end[j], after[j], False
            if after[i] < n:
                before[after[i]] = i
                if (next_rank := rank.get(piece[i : end[after[i]]])) is not None:
                    heapq.heappush(heap, (next_rank, i))
            if before[i] >= 0 and (next_rank := rank.get(piece[before[i] : end[i]])) is not None:
                heapq.heappush(heap, (next_rank, before[i]))
        return [rank[piece[i : end[i]]] for i in range(n) if alive[i]]

    def stable(self, left: int, right: int) -> bool:
        """Whether the two tokens, side by side, are the encoding of their bytes."""
        if (known := self.pairs.get((left, right))) is None:
            if len(self.pairs) > MEMORY:
                self.pairs.clear()
            known = self.pairs[left, right] = self.merged(self.token[left] + self.token[right]) == [left, right]
        return known

    def joined(self, left: list[int], right: list[int]) -> list[int]:
        reach = 2
        while True:
            a, b = max(0, len(left) - reach), min(len(right), reach)
            middle = self.merged(b"".join(self.token[t] for t in left[a:] + right[:b]))
            if (a == 0 or self.stable(left[a - 1], middle[0])) and (b == len(right) or self.stable(middle[-1], right[b])):
                return left[:a] + middle + right[b:]
            reach *= 2

    def piece(self, piece: bytes) -> list[int]:
        if len(piece) <= self.leaf_bytes or piece in self.rank:
            return self.merged(piece)
        half = len(piece) // 2
        return self.joined(self.piece(piece[:half]), self.piece(piece[half:]))

    # matches within one text

    def codes(self, match: str) -> bytes:
        """The match's ids as little-endian 32-bit integers."""
        if (known := self.known.get(match)) is None:
            known = b"".join(t.to_bytes(4, "little") for t in self.piece(match.encode()))
            if len(match) <= MEMORY_CHARS:
                if len(self.known) > MEMORY:
                    self.known.clear()
                self.known[match] = known
        return known

    def part(self, text: str, start: int, end: int) -> tuple[list[str], list[bytes]]:
        """The matches in text[start:end], as if that were all, and the ids of each."""
        if end - start <= self.leaf_chars:
            matches = self.split.findall(text, start, end)
            get, codes = self.known.get, self.codes
            return matches, [get(m) or codes(m) for m in matches]
        seam = (start + end) // 2
        return self.seamed(text, seam, end, self.part(text, start, seam), self.part(text, seam, end))

    def seamed(self, text: str, seam: int, end: int, left: tuple, right: tuple) -> tuple[list[str], list[bytes]]:
        (matches, codes), (right_matches, right_codes) = left, right
        keep, at = len(matches), seam
        while keep and at > seam - LOOKAHEAD:
            keep -= 1
            at -= len(matches[keep])
        window, kept, kept_at = [], 0, seam
        for found in self.split.finditer(text, at, end):
            while kept < len(right_matches) and kept_at < found.start():
                kept_at += len(right_matches[kept])
                kept += 1
            if found.start() >= seam and found.start() == kept_at:
                break
            window.append(found.group())
        else:
            kept = len(right_matches)
        return matches[:keep] + window + right_matches[kept:], codes[:keep] + [self.codes(m) for m in window] + right_codes[kept:]

    def encode(self, text: str) -> bytes:
        return b"".join(self.part(text, 0, len(text))[1])

    def decode(self, ids: list[int]) -> bytes:
        if len(ids) <= LEAF_IDS:
            return b"".join(map(self.token.__getitem__, ids))
        half = len(ids) // 2
        return self.decode(ids[:half]) + self.decode(ids[half:])


def encoded(docs: DataFrame, ranks_path: str, pattern: str, keep_ids: bool = False) -> DataFrame:
    """Each document's token count and digests of its ids and of the bytes they decode to.

    docs: doc_id long, text string; other columns are ignored.  A null text
    counts as empty; an empty text has no tokens and the digests of no bytes.
    Equal texts and repeated ids give equal rows, an empty table none.  With
    keep_ids the ids (array<int>) and the decoded text follow.
    """
    ranks = Path(ranks_path).read_bytes()

    def make():
        bpe = BytePairs(ranks, pattern)

        def work(batch: pa.RecordBatch) -> dict:
            out: dict[str, list] = {k: [] for k in ("n_tokens", "ids_sha256", "decoded_sha256", "ids", "decoded")}
            for text in batch.column("text").to_pylist():
                ids = bpe.encode(text or "")
                tokens = np.frombuffer(ids, "<u4")
                decoded = bpe.decode(tokens.tolist())
                out["n_tokens"].append(len(tokens))
                out["ids_sha256"].append(hashlib.sha256(ids).hexdigest())
                out["decoded_sha256"].append(hashlib.sha256(decoded).hexdigest())
                if keep_ids:
                    out["ids"].append(tokens.astype("<i4"))
                    out["decoded"].append(decoded.decode())
            return out | {"doc_id": batch.column("doc_id")}

        return work

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    return by_slice(texts(docs), make, schema + ", ids array<int>, decoded string" * keep_ids)
