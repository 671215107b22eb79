"""Shared helpers of the training-data operators."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from idlink.llm.hashed_words import mixed

#: Text bytes that a Python worker handles at once, and the most rows that are sent to it at once.
SLICE_BYTES, BATCH_ROWS = 4 << 20, 500


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_batches(df: DataFrame) -> DataFrame:
    """`df`, in a session that sends few rows to a worker at once: whole texts may be long, and both sides hold a batch."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    return df


def texts(docs: DataFrame) -> DataFrame:
    """doc_id and text alone: other columns never reach an operator."""
    small_batches(docs)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def fold(doc_id: Column, parts: int) -> Column:
    """crc32 of the id's decimal text, modulo `parts`; -1 for a null id."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string")), F.lit(parts)), F.lit(-1)).cast("int")


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batches cut so that each holds about `limit` bytes of `column`, one row at least."""
    for batch in batches:
        if not batch.num_rows:
            continue
        size = np.asarray(pc.binary_length(batch.column(column)).fill_null(0)).astype(np.int64)
        start, seen = 0, 0
        for i, n in enumerate(size):
            if i > start and seen + n > limit:
                yield batch.slice(start, i - start)
                start, seen = i, 0
            seen += int(n)
        yield batch.slice(start)


def by_slice(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], dict]], schema: str, column: str = "text", limit: int = SLICE_BYTES) -> DataFrame:
    """Run make()(slice), a dict of columns, over every slice of the rows of `df`, without a shuffle."""
    spark_schema = df.sparkSession.createDataFrame([], schema).schema
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(spark_schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in slices(batches, column, limit):
            out = work(batch)
            arrays = [c if isinstance(c := out[f.name], pa.Array) and c.type == f.type else pa.array(c, type=f.type) if not isinstance(c, pa.Array) else c.cast(f.type) for f in arrow]
            yield pa.RecordBatch.from_arrays(arrays, schema=arrow)

    return small_batches(df).mapInArrow(run, schema)


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's spark.checkpoint.dir; a temporary one only in local mode, where none is set."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoint-"))
    return context.getCheckpointDir()


def checkpointed(df: DataFrame) -> DataFrame:
    """`df` written once to the shared checkpoint folder, so that a lost executor costs no recomputation."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def packed(df: DataFrame, chosen: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]] = iter) -> DataFrame:
    """`df` with each text compressed, as `packed`: what a shuffle of whole texts has to carry; `chosen` may leave rows out before."""
    names = [c for c in df.columns if c != "text"]
    kinds = dict(df.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=1).compress
        for b in slices(chosen(batches)):
            data = [None if t is None else pack(t) for t in b.column("text").cast(pa.binary()).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), pa.array(data, pa.binary())], names=[*names, "packed"])

    return small_batches(df).mapInArrow(run, ", ".join([*(f"`{c}` {kinds[c]}" for c in names), "packed binary"]))


def unpacked(column: pa.Array) -> list[bytes]:
    """The texts' bytes; none for a null."""
    unpack = zstandard.ZstdDecompressor().decompress
    return [b"" if data is None else unpack(data) for data in column.to_pylist()]


def sifted(df: DataFrame, ids: DataFrame, column: str, most_bits: int = 1 << 26) -> DataFrame:
    """Rows of `df` whose long `column` may be among `ids` (one long column): all that are, and few others; texts come packed().

    The Bloom filter that the tasks get has `most_bits` bits at most whatever
    the number of ids, so that it only saves work, and a join must follow.
    """
    name = ids.columns[0]
    bits = int(min(most_bits, max(1 << 10, 12 * ids.count())))

    def places(keys: np.ndarray) -> list[np.ndarray]:
        h = mixed(keys.astype(np.int64).view(np.uint64), 41)
        return [(h + np.uint64(i) * (mixed(h, 43) | np.uint64(1))) % np.uint64(bits) for i in range(4)]

    def set_bits(batches):
        words = np.zeros((bits >> 3) + 1, np.uint8)
        for b in batches:
            for p in places(np.asarray(b.column(0).drop_null())):
                np.bitwise_or.at(words, p >> np.uint64(3), np.uint8(1) << (p & np.uint64(7)).astype(np.uint8))
        at = np.flatnonzero(words)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(words[at], pa.int16())], names=["at", "word"])

    rows = ids.select(F.col(name).cast("long").alias("id")).mapInArrow(set_bits, "at long, word short").groupBy("at").agg(F.bit_or("word").alias("word")).toArrow()
    words = np.zeros((bits >> 3) + 1, np.uint8)
    words[np.asarray(rows["at"])] = np.asarray(rows["word"]).astype(np.uint8)
    shared = df.sparkSession.sparkContext.broadcast(words)

    def sift(batches):
        words = shared.value
        for b in batches:
            ok = np.ones(b.num_rows, bool)
            for p in places(np.asarray(b.column(column).fill_null(0))):
                ok &= (words[p >> np.uint64(3)] >> (p & np.uint64(7)).astype(np.uint8)) & np.uint8(1) == 1
            yield b.filter(pa.array(ok))

    return packed(df, sift) if "text" in df.columns else df.mapInArrow(sift, df.schema)
