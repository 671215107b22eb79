import hashlib

import numpy as np
import pytest

from idlink.llm import repeated_bytes
from idlink.llm.suffix_order import ordered


def brute(rows, length):
    """By the definition: a byte goes if a string over it starts earlier too."""
    place = lambda i: -(1 << 63) if i is None else i
    first = {}
    for i, text in rows:
        raw = (text or "").encode()
        for s in range(len(raw) - length + 1):
            key = raw[s : s + length]
            first[key] = min(first.get(key, (place(i), s)), (place(i), s))
    out = []
    for i, text in rows:
        raw = (text or "").encode()
        gone = bytearray(len(raw))
        for s in range(len(raw) - length + 1):
            if first[raw[s : s + length]] < (place(i), s):
                gone[s : s + length] = b"\1" * length
        spans = sum(1 for k in range(len(gone)) if gone[k] and (k == 0 or not gone[k - 1]))
        kept = bytes(c for c, g in zip(raw, gone) if not g)
        out.append((i, len(raw), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize(("length", "gram"), [(100, 24), (40, 8), (100, 60)])
def test_equals_the_definition(odd_docs, docs, length, gram):
    for df in (docs, odd_docs):
        rows = [(r["doc_id"], r["text"]) for r in df.collect()]
        found = repeated_bytes.deduplicated(df, length, gram)
        assert found.columns == ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
        assert sorted(map(tuple, found.collect()), key=str) == brute(rows, length)


def test_split_keys_equal_the_definition(odd_docs):
    """Every key of differing blocks is split, and nothing changes."""
    rows = [(r["doc_id"], r["text"]) for r in odd_docs.collect()]
    for length, gram in ((100, 24), (40, 8)):
        found = repeated_bytes.deduplicated(odd_docs, length, gram, hot_rows=0)
        assert sorted(map(tuple, found.collect()), key=str) == brute(rows, length)


def test_parts_of_a_block_have_a_common_core():
    rng = np.random.default_rng(2)
    raw = bytes(rng.integers(97, 123, 400).astype(np.uint8))
    for start, count, place in ((50, 60, 70), (3, 1, 0), (10, 77, 76), (90, 30, 29)):
        parts = list(repeated_bytes.split_block(raw, 5, start, count, place, 100))
        strings = [s for _, a, n in parts for s in range(a, a + n)]
        assert sorted(strings) == list(range(start, start + count))
        moved = list(repeated_bytes.split_block(b"#" * 9 + raw, 5, start + 9, count, place, 100))
        assert [k for k, *_ in moved] == [k for k, *_ in parts]


def test_a_text_of_several_pieces(spark):
    rng = np.random.default_rng(1)
    body = rng.integers(97, 123, repeated_bytes.PIECE + 50_000).astype(np.uint8).tobytes().decode()
    at = repeated_bytes.PIECE - 150
    docs = spark.createDataFrame([(1, body), (2, "x" * 99 + body[at : at + 300] + "y"), (3, body[:40])], "doc_id long, text string")
    found = {r["doc_id"]: (r["n_removed"], r["n_spans"]) for r in repeated_bytes.deduplicated(docs).collect()}
    assert found == {1: (0, 0), 2: (300, 1), 3: (0, 0)}


def test_tables_of_the_driver(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in df.collect()]
    assert sorted(map(tuple, repeated_bytes.deduplicated(df).collect()), key=str) == brute(rows, 100)


def test_carried_rows(odd_docs):
    rows = repeated_bytes.deduplicated(odd_docs, carry=True).collect()
    assert {r["row"]["kept"] for r in rows} == {"k"}
    assert any(r["kept"] is None for r in rows) and any(r["kept"] == "" and r["n_removed"] == 0 for r in rows)
    assert sum(r["n_removed"] > 0 and len(r["kept"].encode()) < r["n_bytes"] for r in rows) > 3


def test_texts_cut_into_pieces(spark, monkeypatch):
    monkeypatch.setattr(repeated_bytes, "PIECE", 300)
    import pyarrow as pa

    text = "".join(chr(97 + (i * i) % 23) for i in range(2000)) + "q" * 300
    batch = pa.RecordBatch.from_arrays([pa.array([text, "short"])], names=["text"])
    whole = set()
    for raw, starts, row, offset in repeated_bytes.pieces(batch):
        _, _, begin, count, _ = repeated_bytes.blocks(raw, starts, None)
        for b, n in zip(begin.tolist(), count.tolist()):
            whole.update((int(row[0]), int(offset[0]) + b + k) for k in range(n))
    assert whole == {(0, s) for s in range(len(text) - 99)}


@pytest.mark.parametrize("seed", range(40))
def test_deep_shallow_order(seed):
    rng = np.random.default_rng(seed)
    text = rng.integers(97, 97 + rng.integers(1, 4), rng.integers(60, 300)).astype(np.uint8)
    text = np.tile(text[: rng.integers(1, 30)], 20) if seed % 3 == 0 else text
    depth = int(rng.integers(1, min(50, len(text))))
    at = rng.permutation(np.arange(len(text) - depth + 1))
    order, group = ordered(text, at, depth, int(rng.integers(0, 33)))
    strings = [bytes(text[a : a + depth]) for a in at[order]]
    assert strings == sorted(strings)
    assert all((strings[i] == strings[i + 1]) == (group[i] == group[i + 1]) for i in range(len(strings) - 1))


def test_empty_table(no_docs):
    assert repeated_bytes.deduplicated(no_docs).collect() == []
