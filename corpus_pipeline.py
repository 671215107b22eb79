"""A corpus pipeline of five stages; each is written as Parquet and read again as the next one's documents.

quality      documents that the rule ensemble rejects (score under 0.5) go
near copies  of the documents linked by five-word shingles at a Jaccard
             similarity of 0.8 or more, the one of the smallest id stays
repeats      bytes covered by 100-byte strings that start earlier too are cut
             out of the texts; a document of which nothing but blanks is left
             goes, one that was blank before stays
benchmark    documents that cover half of a test item's words go
encoding     every document's token count and digests of ids and decoded bytes

Clean documents stay as they are.  A null text is an empty one to every stage;
a row without an id has no near copies; extra columns are carried along up to
the last stage.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from idlink import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from idlink.llm import byte_bpe, quality_rules, repeated_bytes, shingle_join, string_tiling
from idlink.llm.common import shared_folder, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels, source = table(spark, sf_dir, "labels"), table(spark, sf_dir, "documents")
    return quality_rules.accepted(docs, quality_rules.learned(source, labels))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return shingle_join.one_of_each(docs, size=5, percent=80)


def repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    cut = repeated_bytes.deduplicated(docs, carry=True).where((F.col("n_removed") == 0) | F.col("kept").rlike(r"\S"))
    changed = {"text": F.col("kept"), "n_chars": F.when(F.col("n_removed") > 0, F.char_length("kept").cast("long")).otherwise(F.col("row.n_chars")) if "n_chars" in docs.columns else None}
    return cut.select(*((changed.get(c) if changed.get(c) is not None else F.col(f"row.`{c}`")).alias(c) for c in docs.columns))


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    rows = docs.select("text", F.struct(*(c for c in docs.columns if c != "text")).alias("row"))
    clean = string_tiling.tested(rows, table(spark, sf_dir, "benchmark")).where("not contaminated")
    return clean.select(*((F.col("text") if c == "text" else F.col(f"row.`{c}`")).alias(c) for c in docs.columns))


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return byte_bpe.encoded(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
STAGES: list[tuple[str, Stage]] = [("quality", quality), ("near_copies", near_copies), ("repeats", repeats), ("benchmark", benchmark), ("encoding", encoding)]
#: No SQL: the classifier is learned, and the tokenizer isn't expressible.
ORACLE_SQL = None


def _remove(spark: SparkSession, folder: str) -> None:
    """Delete a stage's rows, on whatever file system the shared folder is."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage over the table documents; a stage's rows go once the next one's are written."""
    docs, before = table(spark, sf_dir, "documents"), None
    folder = f"{shared_folder(spark)}/corpus-pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        if before:
            _remove(spark, before)
        before = f"{folder}/{name}"
    return docs
