"""Toxicity by a bidirectional gated recurrent network with attention pooling.

A word's input is the sum of learned vectors of its character n-grams and of
the word as a whole; two gated recurrences read each window of words, one from
either side, attention pools their states, and a text's score comes from its
highest window.  Windows overlap by half and cover whole texts.  Training is
numpy alone, over a bounded sample of labelled rows, of whatever length: texts
are cut into segments on the executors, and a text of more than SEGMENTS gives
that many, drawn by a seeded hash over all of it.  Vectors start from log-odds
in the sample, and the windows of a labelled text to learn from are those that
the network itself finds highest.
"""

from __future__ import annotations

import zlib
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from idlink.llm.common import by_slice, fold, slices, texts
from idlink.llm.hashed_words import mixed
from idlink.llm.labelled import sample
from idlink.llm.language_models import WIDTH, grams

#: Rows to learn from at most; words of a segment of one, and the most segments of a text, drawn from all of it.
SAMPLE, SEGMENT, SEGMENTS = 5000, 256, 16
#: Words of a window and between the starts of two.
WINDOW, STRIDE = 32, 16
INPUT, HIDDEN, FEATURES = 8, 8, 20_000
ORDERS = (3, 4, 5)
MEMORY, BLOCK = 200_000, 8192
WORDS = regex.compile(r"\p{L}+")


def features(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the words' character n-grams and of the words themselves, and the word that each is of."""
    code, word = grams(words)
    codes, of = [], []
    for n in ORDERS:
        part = code & ((1 << WIDTH * n) - 1)
        whole = part >> (WIDTH * (n - 1)) > 0  # no shorter ones at a word's start
        codes.append(mixed(part[whole].view(np.uint64), n))
        of.append(word[whole])
    starts = np.flatnonzero(np.diff(word, prepend=-1))
    place = np.arange(len(word)) - starts[word] if len(word) else word
    codes.append(mixed(np.add.reduceat(mixed((code & ((1 << WIDTH) - 1)).view(np.uint64) ^ (place.astype(np.uint64) << np.uint64(20)), 8), starts), 9) if len(starts) else np.zeros(0, np.uint64))
    of.append(np.arange(len(words)))
    return np.concatenate(codes), np.concatenate(of)


def windows(sizes: np.ndarray, length: int = WINDOW, stride: int = STRIDE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Text, first word (counted over all texts) and number of words of each window; a text without words has none."""
    n = np.where(sizes > 0, np.maximum(0, -(-(sizes - length) // stride)) + 1, 0)
    text = np.repeat(np.arange(len(sizes)), n)
    into = (np.arange(len(text)) - np.repeat(np.cumsum(n) - n, n)) * stride
    return text, (np.cumsum(sizes) - sizes)[text] + into, np.minimum(length, sizes[text] - into)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-x))


class Network:
    def __init__(self, codes: np.ndarray, odds: np.ndarray, seed: int = 1):
        rng = np.random.default_rng(seed)
        draw = lambda *shape: (rng.standard_normal(shape) * 0.5 / np.sqrt(shape[0])).astype(np.float32)
        self.codes = codes
        vectors = draw(len(codes) + 1, INPUT) * 0.2
        vectors[:-1, 0] = odds / 2
        vectors[-1] = 0
        self.p = {"vectors": vectors.astype(np.float32), "pool_w": draw(2 * HIDDEN, HIDDEN), "pool_v": draw(HIDDEN, 1), "out_w": draw(2 * HIDDEN, 1), "out_b": np.zeros(1, np.float32)}
        for side in ("f", "b"):
            self.p |= {f"{side}_x": draw(INPUT, 3 * HIDDEN) * 2, f"{side}_h": draw(HIDDEN, 3 * HIDDEN), f"{side}_c": np.zeros(3 * HIDDEN, np.float32)}
        self.scale = (1.0, 0.0)

    def rows(self, codes: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of the known codes, with their words."""
        if not len(self.codes):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = np.minimum(np.searchsorted(self.codes, codes), len(self.codes) - 1)
        known = self.codes[at] == codes
        return at[known], of[known]

    def inputs(self, at: np.ndarray, of: np.ndarray, n: int) -> np.ndarray:
        total = np.stack([np.bincount(of, self.p["vectors"][at, k], n) for k in range(INPUT)], 1) if len(at) else np.zeros((n, INPUT))
        return np.tanh(total).astype(np.float32)

    def projected(self, inputs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """What each word adds to the gates of either direction."""
        return tuple(inputs @ self.p[f"{s}_x"] + self.p[f"{s}_c"] for s in ("f", "b"))

    def run(self, forth: np.ndarray, back: np.ndarray, words: np.ndarray, size: np.ndarray, keep: bool = False):
        """Logit of each window; words: (windows, time) rows of the projections, of which `size` count."""
        n, time = words.shape
        states = np.zeros((time, n, 2 * HIDDEN), np.float32)
        tape = {}
        for side, table in (("f", forth), ("b", back)):
            h, steps, weights = np.zeros((n, HIDDEN), np.float32), [], self.p[f"{side}_h"]
            at = slice(0, HIDDEN) if side == "f" else slice(HIDDEN, 2 * HIDDEN)
            for t in range(time) if side == "f" else range(time - 1, -1, -1):
                live = (t < size)[:, None]
                x, u = table[words[:, t]], h @ weights
                gates = _sigmoid(x[:, : 2 * HIDDEN] + u[:, : 2 * HIDDEN])
                z, r = gates[:, :HIDDEN], gates[:, HIDDEN:]
                new = np.tanh(x[:, 2 * HIDDEN :] + r * u[:, 2 * HIDDEN :])
                out = np.where(live, new + z * (h - new), h)
                if keep:
                    steps.append((t, h, z, r, new, u[:, 2 * HIDDEN :], live))
                states[t, :, at] = h = out
            tape[side] = steps
        inner = np.tanh(states @ self.p["pool_w"])
        energy = (inner @ self.p["pool_v"])[:, :, 0]
        energy[np.arange(time)[:, None] >= size[None, :]] = -1e9
        share = np.exp(energy - energy.max(0))
        share /= share.sum(0)
        pooled = np.einsum("tn,tnk->nk", share, states)
        logit = (pooled @ self.p["out_w"])[:, 0] + self.p["out_b"][0]
        return (logit, (states, inner, share, pooled, tape)) if keep else logit

    def gradients(self, inputs: np.ndarray, words: np.ndarray, size: np.ndarray, y: np.ndarray) -> tuple[dict[str, np.ndarray], np.ndarray]:
        """Of the mean log loss: by the weights, and by the words' inputs."""
        forth, back = self.projected(inputs)
        logit, (states, inner, share, pooled, tape) = self.run(forth, back, words, size, True)
        g: dict[str, np.ndarray] = {}
        d_logit = ((_sigmoid(logit) - y) / len(y)).astype(np.float32)[:, None]
        g["out_w"], g["out_b"] = pooled.T @ d_logit, d_logit.sum(0)
        d_pooled = d_logit @ self.p["out_w"].T
        d_states = share[:, :, None] * d_pooled
        d_share = np.einsum("nk,tnk->tn", d_pooled, states)
        d_energy = share * (d_share - (share * d_share).sum(0))
        d_inner = d_energy[:, :, None] * self.p["pool_v"][:, 0] * (1 - inner**2)
        g["pool_v"] = np.einsum("tn,tnk->k", d_energy, inner)[:, None]
        g["pool_w"] = np.einsum("tnk,tnj->kj", states, d_inner)
        d_states += d_inner @ self.p["pool_w"].T
        d_inputs = np.zeros_like(inputs)
        for side, at in (("f", slice(0, HIDDEN)), ("b", slice(HIDDEN, 2 * HIDDEN))):
            weights, d_h = self.p[f"{side}_h"], np.zeros((len(y), HIDDEN), np.float32)
            g_h, by_word = np.zeros_like(weights), np.zeros((len(inputs), 3 * HIDDEN), np.float32)
            for t, h, z, r, new, u_new, live in reversed(tape[side]):
                d_out = d_h + d_states[t, :, at]
                d_live = d_out * live
                d_new = d_live * (1 - z) * (1 - new**2)
                d_gate = np.concatenate([d_live * (h - new) * z * (1 - z), d_new * u_new * r * (1 - r)], 1)
                d_u = np.concatenate([d_gate, d_new * r], 1)
                d_h = d_out * ~live + d_live * z + d_u @ weights.T
                g_h += h.T @ d_u
                np.add.at(by_word, words[:, t], np.concatenate([d_gate, d_new], 1))
            g[f"{side}_h"], g[f"{side}_x"], g[f"{side}_c"] = g_h, inputs.T @ by_word, by_word.sum(0)
            d_inputs += by_word @ self.p[f"{side}_x"].T
        return g, d_inputs


def _matrix(words: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The windows' words as a matrix; beyond a window's size any word stands."""
    return words[np.minimum(first[:, None] + np.arange(WINDOW), len(words) - 1)]


def segments(text: str | None, seed: str = "", most: int = SEGMENTS) -> list[list[str]]:
    """The text's words in segments that overlap by half a window; of more than `most` those of least seeded hash, in order."""
    found = WORDS.findall((text or "").lower())
    step = SEGMENT - STRIDE
    starts = list(range(0, max(1, len(found) - STRIDE), step))
    if len(starts) > most:
        starts = sorted(sorted(starts, key=lambda a: zlib.crc32(f"{seed}:{a}".encode()))[:most])
    return [found[a : a + SEGMENT] for a in starts]


class Sample:
    """Texts, each a list of segments, as numbers of distinct words, with the words' features."""

    def __init__(self, rows: list[list[list[str]]]):
        number: dict[str, int] = {}
        every = [part for parts in rows for part in parts]
        self.words = np.fromiter((number.setdefault(w, len(number)) for w in chain.from_iterable(every)), np.int64)
        sizes = np.fromiter(map(len, every), np.int64, len(every))
        owner = np.repeat(np.arange(len(rows)), [len(parts) for parts in rows])
        self.vocabulary = list(number)
        self.text = np.repeat(owner, sizes)
        segment, first, size = windows(sizes)
        self.windows = owner[segment], first, size

    def features(self) -> tuple[np.ndarray, np.ndarray]:
        """Codes of all words' features, and the word of each."""
        parts = [features(self.vocabulary[i : i + 20_000]) for i in range(0, len(self.vocabulary), 20_000)]
        return np.concatenate([c for c, _ in parts]), np.concatenate([(w + i * 20_000).astype(np.int32) for i, (_, w) in enumerate(parts)])

    def odds(self, y: np.ndarray, use: np.ndarray, code: np.ndarray, of: np.ndarray, least: int = 3) -> tuple[np.ndarray, np.ndarray]:
        """The FEATURES codes that tell most of the label in the texts of `use`, sorted, with their log-odds."""
        n = len(self.vocabulary)
        pairs = np.unique(self.text * np.int64(n) + self.words)
        pairs = pairs[use[pairs // n]]
        word, label = pairs % n, y[pairs // n]
        seen = np.stack([np.bincount(word[label == k], minlength=n) for k in (0, 1)])
        order = np.argsort(code)
        new = np.concatenate([[True], code[order[1:]] != code[order[:-1]]])
        first = np.flatnonzero(new)
        codes = code[order[first]]
        no, yes = (np.add.reduceat(s[of[order]], first) for s in seen)
        share = [(s + 0.5) / (c + 1.0) for s, c in ((no, (y[use] == 0).sum()), (yes, (y[use] == 1).sum()))]
        lead = np.log(share[1] / share[0])
        sure = np.abs(lead) * np.sqrt(np.minimum(no, yes) + np.maximum(no, yes) * (np.minimum(no, yes) == 0) * 0.5)
        chosen = np.flatnonzero(no + yes >= least)
        chosen = np.sort(chosen[np.argsort(-sure[chosen], kind="stable")[:FEATURES]])
        return codes[chosen], np.clip(lead[chosen], -4, 4)


def trained(rows: list[list[list[str]]], y: np.ndarray, rounds: int = 3, epochs: int = 3, batch: int = 256, rate: float = 0.01, seed: int = 5) -> Network:
    """A network of the labelled texts, each a list of segments; without both labels one that gives every text the share of label 1."""
    data = Sample(rows)
    if len(np.unique(y)) < 2 or not len(data.words):
        net = Network(np.zeros(0, np.uint64), np.zeros(0))
        share = (y.sum() + 0.5) / (len(y) + 1)
        net.scale = (0.0, float(np.log(share / (1 - share))))
        return net
    rng = np.random.default_rng(seed)
    aside = rng.random(len(y)) < 0.2
    fit = ~aside if len(np.unique(y[~aside])) == 2 else np.ones(len(y), bool)
    code, of = data.features()
    net = Network(*data.odds(y, fit, code, of))
    at, of = net.rows(code, of)
    del code
    order = np.argsort(of, kind="stable")
    at, of = at[order], of[order]
    starts = np.searchsorted(of, np.arange(len(data.vocabulary) + 1))

    def part_of(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = starts[words + 1] - starts[words]
        own = np.repeat(np.arange(len(words)), n)
        return at[np.repeat(starts[words], n) + np.arange(len(own)) - np.repeat(np.cumsum(n) - n, n)], own

    text, first, size = data.windows

    def logits() -> np.ndarray:
        forth, back = net.projected(net.inputs(at, of, len(data.vocabulary)))
        return np.concatenate([net.run(forth, back, _matrix(data.words, first[i : i + BLOCK], size[i : i + BLOCK]), size[i : i + BLOCK]) for i in range(0, len(first), BLOCK)])

    def highest(by: np.ndarray, most: int) -> np.ndarray:
        order = np.lexsort((-by, text))
        place = np.arange(len(order)) - np.searchsorted(text[order], text[order])
        return order[place < most]

    moments = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in net.p.items()}
    step = 0
    prior = net.inputs(at, of, len(data.vocabulary))[:, 0]
    lead = np.concatenate([[0], np.cumsum(np.maximum(prior[data.words], 0))])
    by = lead[first + size] - lead[first]
    for turn in range(rounds):
        chosen = highest(by, 1 if turn else 2)
        spread = rng.choice(np.flatnonzero(y[text] == 0), min((y[text] == 0).sum(), len(y)), replace=False)
        chosen = np.unique(np.concatenate([chosen, spread]))
        chosen = chosen[fit[text[chosen]]]
        for _ in range(epochs):
            for i in range(0, len(chosen), batch):
                if i == 0:
                    rng.shuffle(chosen)
                w = chosen[i : i + batch]
                vocabulary, words = np.unique(_matrix(data.words, first[w], size[w]), return_inverse=True)
                rows_at, rows_of = part_of(vocabulary)
                inputs = net.inputs(rows_at, rows_of, len(vocabulary))
                g, d_inputs = net.gradients(inputs, words.reshape(len(w), WINDOW), size[w], y[text[w]].astype(np.float32))
                d_total = d_inputs * (1 - inputs**2)
                g["vectors"] = np.stack([np.bincount(rows_at, d_total[rows_of, k], len(net.p["vectors"])) for k in range(INPUT)], 1).astype(np.float32)
                step += 1
                for k, v in net.p.items():
                    m, s = moments[k]
                    m += 0.1 * (g[k] - m)
                    s += 0.001 * (g[k] ** 2 - s)
                    v -= rate / (1 + 0.01 * step) * (m / (1 - 0.9**step)) / (np.sqrt(s / (1 - 0.999**step)) + 1e-7)
        by = logits()
    # the scores of texts that the weights weren't fitted to
    use = aside if fit.sum() < len(y) and len(np.unique(y[aside])) == 2 else np.ones(len(y), bool)
    top = np.full(len(y), -20.0)
    np.maximum.at(top, text, by)
    a, b = 1.0, 0.0
    for _ in range(300):
        p = _sigmoid(a * top[use] + b)
        a, b = max(0.05, a - 0.05 * ((p - y[use]) * top[use]).mean() - 0.001 * (a - 1)), b - 0.2 * (p - y[use]).mean()
    net.scale = (float(a), float(b))
    return net


def scored(docs: DataFrame, labels: DataFrame, most: int = SAMPLE) -> DataFrame:
    """doc_id, held_out, score, predicted and n_windows of every document, by its text alone.

    A text without letters (null, empty, digits alone) has no window and the
    score of the least toxic window there can be; texts of any length are
    scored whole, and learned from by SEGMENTS segments at most, drawn over all
    of the text; equal texts score alike, so repeated rows do; a null id is
    never held out; without labels of both kinds the score is the smoothed
    share of label 1; an empty table gives no rows.  Other columns are ignored.
    At most `most` labelled rows are learned from, those of least seeded hash.
    """
    chosen = sample(docs, labels, "toxic", 4, 2, most)

    def cut(batches):
        for b in slices(batches):
            parts = [segments(t, str(i)) for i, t in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True)]
            joined = pa.array([[" ".join(p) for p in text] for text in parts], pa.list_(pa.string()))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), joined, b.column("y")], names=["doc_id", "parts", "y"])

    rows = chosen.select("doc_id", "text", "y").mapInArrow(cut, "doc_id long, parts array<string>, y int").toArrow()
    order = np.argsort(np.asarray(rows["doc_id"]), kind="stable")
    rows = rows.take(pa.array(order))
    net = trained([[p.split() for p in text] for text in rows["parts"].to_pylist()], np.asarray(rows["y"]).astype(np.int64))
    shared = docs.sparkSession.sparkContext.broadcast(net)

    def make():
        net = shared.value
        known: dict[str, int] = {}
        forth = back = np.zeros((0, 3 * HIDDEN), np.float32)

        def work(batch: pa.RecordBatch) -> dict:
            nonlocal forth, back
            found = [WORDS.findall(t.lower()) if t else [] for t in batch.column("text").to_pylist()]
            if len(known) > MEMORY:
                known.clear()
                forth, back = forth[:0], back[:0]
            new = list({w for w in chain.from_iterable(found) if w not in known})
            if new:
                tables = [net.projected(net.inputs(*net.rows(*features(part)), len(part))) for i in range(0, len(new), 50_000) for part in [new[i : i + 50_000]]]
                known.update(zip(new, range(len(forth), len(forth) + len(new)), strict=True))
                forth, back = np.concatenate([forth, *(t[0] for t in tables)]), np.concatenate([back, *(t[1] for t in tables)])
            sizes = np.fromiter(map(len, found), np.int64, len(found))
            words = np.fromiter(map(known.__getitem__, chain.from_iterable(found)), np.int64, int(sizes.sum()))
            text, first, size = windows(sizes)
            top = np.full(len(found), -20.0)
            for i in range(0, len(first), BLOCK):
                part = slice(i, i + BLOCK)
                np.maximum.at(top, text[part], net.run(forth, back, _matrix(words, first[part], size[part]), size[part]))
            a, b = net.scale
            return {"doc_id": batch.column("doc_id"), "score": _sigmoid(a * top + b), "n_windows": np.bincount(text, minlength=len(found))}

        return work

    out = by_slice(texts(docs), make, "doc_id long, score double, n_windows long")
    return out.select("doc_id", (fold(F.col("doc_id"), 4) == 2).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"), "n_windows")
