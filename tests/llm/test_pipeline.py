import pathlib
import urllib.parse

import corpus_pipeline
from idlink.llm import string_tiling

SF = "/root/testdata/sf0.01"


def test_stages_keep_columns_and_take_effect(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    counts = [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        if name != "encoding":
            assert out.dtypes == docs.dtypes
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        counts.append(docs.count())
    assert counts[0] > counts[1] > counts[2] >= counts[3] > counts[4] == counts[5]
    assert string_tiling.tested(spark.read.parquet(str(tmp_path / "benchmark")), spark.read.parquet(f"{SF}/benchmark.parquet")).where("contaminated").count() == 0


def test_stages_take_odd_and_empty_tables(spark, odd_docs, no_docs):
    from pyspark.sql import functions as F

    for docs in (odd_docs.withColumns({"coverage": F.lit(7.0), "n_removed": F.lit("x"), "component_id": F.lit(1), "log_words": F.lit(2)}), no_docs):
        n = docs.count()
        for name, stage in corpus_pipeline.STAGES:
            rows = stage(spark, docs, SF)
            assert rows.count() <= n
            if name != "encoding":
                assert rows.dtypes == docs.dtypes
                if n and rows.count():
                    assert {tuple(r) for r in rows.select("coverage", "n_removed", "component_id", "log_words").collect()} == {(7.0, "x", 1, 2)}


def by_hand(spark, rows, sf):
    """doc_id, n_tokens and ids_sha256 of what five plain stages leave of (doc_id, text) rows."""
    import hashlib
    import struct

    from idlink import _tokenizer_assets
    import test_shingle_join
    from idlink.llm import quality_rules

    labels, source = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("labels", "documents"))
    intercept, rules = quality_rules.learned(source, labels)
    measures = quality_rules.statistics(quality_rules.F.col("text"))
    held = {r["doc_id"]: r for r in source.select("doc_id", *(m.cast("double").alias(k) for k, m in measures.items())).collect()}
    fits = lambda r, rule: all(r[n] <= cut if sign == "<=" else r[n] > cut for n, sign, cut in rule)
    rows = [(i, t) for i, t in rows if intercept + sum(w for w, rule in rules if fits(held[i], rule)) >= 0]
    groups = test_shingle_join.brute(rows, 5, 80)
    rows = [(i, t) for i, t in rows if groups[i][1] == i]
    first, kept = {}, []
    for i, t in sorted(rows):
        raw = (t or "").encode()
        for s in range(len(raw) - 99):
            first.setdefault(raw[s : s + 100], (i, s))
    for i, t in rows:
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for s in range(len(raw) - 99):
            if first[raw[s : s + 100]] < (i, s):
                gone[s : s + 100] = b"\1" * 100
        left = bytes(c for c, g in zip(raw, gone) if not g).decode("utf-8", "ignore")
        if left.strip() or not any(gone):
            kept.append((i, left))
    import pyarrow as pa

    words = lambda texts: [h.tolist() for text in texts for h in [string_tiling.tokens(pa.array([text]))[0].astype("int64") & ((1 << 62) - 1)]]
    items = words(r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect())
    clean = []
    for (i, t), doc in zip(kept, words(t for _, t in kept)):
        if not any(len(item) >= 5 and set(item) & set(doc) and sum(n for *_, n in string_tiling.tiles(doc, item, 5)) >= 0.5 * len(item) for item in items):
            clean.append((i, t))
    encoder = reference_encoder(_tokenizer_assets)
    out = []
    for i, t in clean:
        ids = encoder.encode_ordinary(t)
        out.append((i, len(ids), hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest()))
    return sorted(out)


def reference_encoder(_tokenizer_assets):
    import tiktoken
    from tiktoken.load import load_tiktoken_bpe

    ranks = load_tiktoken_bpe(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    return tiktoken.Encoding("x", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_rows_equal_plain_stages(spark):
    sf = "/root/testdata/sf0.001"
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    found = corpus_pipeline.run(spark, sf).select("doc_id", "n_tokens", "ids_sha256").collect()
    assert sorted(map(tuple, found)) == by_hand(spark, rows, sf) != []


def test_run(spark):
    """Only the last stage's rows are left in the shared folder."""
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert set(out.columns) == {"doc_id", "n_tokens", "ids_sha256", "decoded_sha256"}
    files = [pathlib.Path(urllib.parse.urlparse(f).path) for f in out.inputFiles()]
    assert [p.name for p in files[0].parents[1].iterdir()] == ["encoding"]
