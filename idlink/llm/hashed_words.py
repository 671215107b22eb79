"""Words of many texts at once: boundaries and 64-bit hashes by array operations on UTF-8 bytes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_ASCII_LOWER = np.arange(256, dtype=np.uint8)
_ASCII_LOWER[65:91] += 32
#: Space, tab, line feed, vertical tab, form feed, carriage return.
BLANK = np.zeros(256, bool)
BLANK[[32, 9, 10, 11, 12, 13]] = True
_BASE, _MIX = 0x9E3779B97F4A7C15, (0xBF58476D1CE4E5B9, 0x94D049BB133111EB)
_powers = np.ones(1, np.uint64)


def powers(n: int) -> np.ndarray:
    """The base's powers from 0 to n - 1, modulo 2 to the 64."""
    global _powers
    while len(_powers) < n:
        _powers = np.concatenate([_powers, _powers * np.uint64(pow(_BASE, len(_powers), 1 << 64))])
    return _powers[:n]


def mixed(h: np.ndarray, salt: int = 0) -> np.ndarray:
    h = h + np.uint64((_BASE * (salt + 1)) & ((1 << 64) - 1))
    h = (h ^ (h >> np.uint64(30))) * np.uint64(_MIX[0])
    h = (h ^ (h >> np.uint64(27))) * np.uint64(_MIX[1])
    return h ^ (h >> np.uint64(31))


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The column's bytes end to end, a null text having none, and where each text starts and the last ends."""
    column = column.cast(pa.large_binary()).fill_null(b"")
    _, starts, data = column.buffers()
    at = np.frombuffer(starts, np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def ascii_lower(raw: np.ndarray) -> np.ndarray:
    return _ASCII_LOWER[raw]


def words(raw: np.ndarray, starts: np.ndarray, within: np.ndarray, alone: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hash, text's index, first place and end of each run of bytes (or code points) that are `within` words; none crosses texts.

    alone: those that are words by themselves.
    """
    n = len(raw)
    if not n or not within.any():
        none = np.zeros(0, np.int64)
        return none.astype(np.uint64), none, none, none
    edge = np.zeros(n + 1, bool)
    edge[starts] = True
    if alone is not None:
        edge[:n] |= alone
        edge[1:] |= alone
    first = within.copy()
    first[1:] &= ~within[:-1] | edge[1:n]
    last = within.copy()
    last[:-1] &= ~within[1:] | edge[1:n]
    begin, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    length = end - begin
    packed = np.concatenate([[0], np.cumsum(length)])
    into = np.arange(packed[-1]) - np.repeat(packed[:-1], length)
    h = np.add.reduceat((raw[within].astype(np.uint64) + np.uint64(1)) * powers(int(length.max()))[into], packed[:-1])
    return mixed(h, 1), np.searchsorted(starts, begin, "right") - 1, begin, end


def shingles(h: np.ndarray, size: int) -> np.ndarray:
    """Hashes of each `size` words in a row, across texts too."""
    n = len(h) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for i in range(size):
        out = mixed(out ^ h[i : i + n], 2 + i)
    return out


def shingle_sets(column: pa.Array, size: int) -> list[np.ndarray]:
    """The sorted distinct `size`-word shingles of each text; of fewer words all as one; none without words."""
    raw, starts = utf8(column)
    raw = ascii_lower(raw)
    h, text, _, _ = words(raw, starts, ~BLANK[raw])
    every, bounds = shingles(h, size), np.searchsorted(text, np.arange(len(starts)))
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if b - a >= size:
            out.append(np.unique(every[a : b - size + 1]))
        elif b > a:
            out.append(mixed(shingles(h[a:b], b - a), 97))
        else:
            out.append(np.zeros(0, np.uint64))
    return out
