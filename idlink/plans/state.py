"""State of iterative plans, kept where driver and executors share a folder."""

from __future__ import annotations

import tempfile
import time
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame


def _folder(df: DataFrame) -> str:
    """The session's checkpoint folder; a temporary one only in local mode, where none is set."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        folder = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if folder is None and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoint-"))
    return context.getCheckpointDir()


def materialised(df: DataFrame) -> DataFrame:
    """`df` written once to the checkpoint folder, as rows."""
    _folder(df)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """`df` written once to the checkpoint folder, as Parquet: for tables as long as the pages' own, whose keys repeat and whose columns are read apart."""
    path = f"{_folder(df)}/stored-{uuid.uuid4().hex}"
    with _together(df.sparkSession), _cleared(df.sparkSession):
        df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def dealt(df: DataFrame) -> DataFrame:
    """`df` written once as rows that stay dealt out by the keys of its last shuffle, so that joins by these leave it where it is."""
    conf, key = df.sparkSession.conf, "spark.sql.adaptive.enabled"
    before = conf.get(key)
    conf.set(key, "false")  # an adaptive plan doesn't tell how its rows are dealt
    try:
        with _together(df.sparkSession), _cleared(df.sparkSession):
            return materialised(df)
    finally:
        conf.set(key, before)


def forget(*tables: DataFrame) -> None:
    """Remove what stored() wrote; of tables that nothing will read again."""
    for df in tables:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.stored_at)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


#: Seconds from which a write may have shuffled so much that its files are worth being collected at once.
LONG = 2.0


@contextmanager
def _cleared(spark):
    """What a long write shuffled goes: it is of no use any more, and the context's cleaner removes it once it is collected."""
    began = time.monotonic()
    yield
    if time.monotonic() - began > LONG:
        spark._jvm.System.gc()


@contextmanager
def _together(spark):
    """Rows dealt out by some of a join's keys aren't dealt out once more for it."""
    key = "spark.sql.requireAllClusterKeysForCoPartition"
    before = spark.conf.get(key)
    spark.conf.set(key, "false")
    try:
        yield
    finally:
        spark.conf.set(key, before)
