"""Ordering suffixes of a byte string to a bounded depth: deep-shallow sorting.

Shallow: multikey quicksort.  A group is parted in three by one of its own
symbols, of eight bytes: what is less, equal and greater; the equal part goes
on with the next symbol.  All open groups take a step at once.  Deep: each
group whose suffixes still agree at the shallow depth becomes a blind trie.  A
suffix goes down by the bytes at the branching places alone, is compared once
with the leaf that it comes to, and is put in where the two differ.
"""

from __future__ import annotations

import numpy as np

SYMBOL, SHALLOW = 8, 24


def shallow(symbols: np.ndarray, at: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """An order of the suffixes `at` by their first `depth` bytes, and the group of each place in it."""
    n = len(at)
    order, heads = np.arange(n), np.zeros(n, bool)  # heads: places where a group begins
    heads[:1] = True
    # open groups, one after the other: their places, suffixes, sizes, and bytes in which each agrees
    places = np.arange(n) if n > 1 and depth > 0 else np.zeros(0, np.int64)
    members, size, agreed = at[places], np.array([n]), np.zeros(1, np.int64)
    while len(places):
        start = np.cumsum(size) - size
        word = symbols[members + np.repeat(agreed, size)]
        pivot = np.repeat(word[start + size // 2], size)
        less, more = word < pivot, word > pivot
        upto = [np.concatenate([[0], np.cumsum(x)]) for x in (less, more)]
        n_less, n_more = (u[start + size] - u[start] for u in upto)
        n_same = size - n_less - n_more
        # a stable move of each to its part: by how many of the part stand before it
        before = [u[:-1] - np.repeat(u[start], size) for u in upto]
        into = np.arange(len(places)) - np.repeat(start, size)
        to = np.where(less, before[0], np.where(more, np.repeat(n_less + n_same, size) + before[1], np.repeat(n_less, size) + into - before[0] - before[1]))
        to += np.repeat(start, size)
        moved, numbers = np.empty_like(members), np.empty_like(members)
        moved[to], numbers[to] = members, order[places]
        order[places], members = numbers, moved
        parts = np.stack([n_less, n_same, n_more], 1).ravel()
        agreed = np.repeat(agreed, 3)
        agreed[1::3] += SYMBOL
        agreed, parts = agreed[parts > 0], parts[parts > 0]
        heads[places[np.cumsum(parts) - parts]] = True
        goes_on = (parts > 1) & (agreed < depth)
        within = np.repeat(goes_on, parts)
        places, members, size, agreed = places[within], members[within], parts[goes_on], agreed[goes_on]
    return order, np.cumsum(heads) - 1


class BlindTrie:
    """Strings of one length in a trie whose nodes know their branching place alone."""

    __slots__ = ("depth", "root")

    def __init__(self, text: bytes, member: int):
        self.depth, self.root = len(text), (int.from_bytes(text), text, [member])

    def add(self, text: bytes, member: int) -> None:
        node = self.root
        while len(node) == 2:  # an inner node: the branching place, and the children by their byte there
            children = node[1]
            node = children.get(text[node[0]]) or next(iter(children.values()))
        value = int.from_bytes(text)
        differ = value ^ node[0]
        if not differ:
            node[2].append(member)
            return
        place = self.depth - (differ.bit_length() + 7) // 8
        leaf, other = (value, text, [member]), node[1][place]
        above, byte, node = None, -1, self.root
        while len(node) == 2 and node[0] < place:
            above, byte = node, text[node[0]]
            node = node[1][byte]
        if len(node) == 2 and node[0] == place:
            node[1][text[place]] = leaf
            return
        branch = (place, {other: node, text[place]: leaf})
        if above is None:
            self.root = branch
        else:
            above[1][byte] = branch

    def classes(self) -> list[list[int]]:
        """Members of equal strings together, in the strings' order."""
        out, waiting = [], [self.root]
        while waiting:
            node = waiting.pop()
            if len(node) == 3:
                out.append(node[2])
            else:
                waiting.extend(node[1][byte] for byte in sorted(node[1], reverse=True))
        return out


def ordered(text: np.ndarray, at: np.ndarray, depth: int, shallow_depth: int = SHALLOW) -> tuple[np.ndarray, np.ndarray]:
    """The order of the suffixes that start `at`, by `depth` bytes each, and the number of each place's class of equals.

    text: uint8; each suffix must have `depth` bytes.
    """
    n = len(at)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    shallow_depth = min(shallow_depth, depth) // SYMBOL * SYMBOL
    padded = np.concatenate([text, np.zeros(SYMBOL, np.uint8)])
    symbols = np.lib.stride_tricks.sliding_window_view(padded, SYMBOL)[: len(text)]
    wide = np.ascontiguousarray(symbols).view(">u8").ravel().astype(np.uint64) if shallow_depth else np.zeros(0, np.uint64)
    order, group = shallow(wide, at, shallow_depth)
    del wide
    new = np.concatenate([[True], group[1:] != group[:-1]])
    starts = np.flatnonzero(new)
    size = np.diff(np.append(starts, n))
    raw, begin = text.tobytes(), at.tolist()
    many = np.flatnonzero(size > 1)
    for a, k in zip(starts[many].tolist(), size[many].tolist(), strict=True):
        members = order[a : a + k].tolist()
        trie = BlindTrie(raw[begin[members[0]] : begin[members[0]] + depth], members[0])
        for m in members[1:]:
            trie.add(raw[begin[m] : begin[m] + depth], m)
        place = a
        for same in trie.classes():
            order[place : place + len(same)] = same
            new[place : place + len(same)] = False
            new[place] = True
            place += len(same)
    return order, np.cumsum(new) - 1
