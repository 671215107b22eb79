import base64
import hashlib
import random

import numpy as np
from idlink import _tokenizer_assets
import pytest
import tiktoken

from idlink.llm import byte_bpe

PATH = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


@pytest.fixture(scope="module")
def library():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(PATH, "rb"))}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


@pytest.mark.parametrize(("leaf_chars", "leaf_bytes"), [(1, 1), (3, 2), (7, 5), (2048, 32)])
def test_joins_at_any_leaf_size_equal_the_library(library, leaf_chars, leaf_bytes):
    bpe = byte_bpe.BytePairs(open(PATH, "rb").read(), _tokenizer_assets.PATTERN, leaf_chars, leaf_bytes)
    rng = random.Random(leaf_chars)
    for k in range(400):
        text = "".join(rng.choice("abeth'sltré ß  \n\t01?!|ة中😀<|endoftext|>") for _ in range(rng.randint(0, 70)))
        text = text[:4] * 15 if k % 5 == 0 else text
        ids = np.frombuffer(bpe.encode(text), "<u4").tolist()
        assert ids == library.encode_ordinary(text)
        assert bpe.decode(ids).decode() == text


def test_long_runs(library):
    bpe = byte_bpe.BytePairs(open(PATH, "rb").read(), _tokenizer_assets.PATTERN)
    for text in ("a" * 5000, " " * 5000, "ab" * 4000, "é" * 3000, "nowordsbreakhere" * 300):
        assert np.frombuffer(bpe.encode(text), "<u4").tolist() == library.encode_ordinary(text)


def test_documents(odd_docs, library):
    rows = byte_bpe.encoded(odd_docs, PATH, _tokenizer_assets.PATTERN, keep_ids=True).collect()
    source = sorted(((r["doc_id"] is None, r["doc_id"] or 0, r["text"] or "") for r in odd_docs.collect()))
    found = sorted(((r["doc_id"] is None, r["doc_id"] or 0, r["decoded"]) for r in rows))
    assert found == source
    for r in rows:
        ids = library.encode_ordinary(r["decoded"])
        assert r["ids"] == ids and r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(r["decoded"].encode()).hexdigest()


def test_empty_table(no_docs):
    assert byte_bpe.encoded(no_docs, PATH, _tokenizer_assets.PATTERN).collect() == []
