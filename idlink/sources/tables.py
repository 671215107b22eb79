"""Scans and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """A table of the folder; `cols` alone are read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def partitioned(spark: SparkSession, path: str) -> DataFrame:
    """A partitioned Parquet folder; filters on the partition columns read matching folders alone."""
    return spark.read.option("basePath", path).parquet(path)


def roundtrip(df: DataFrame, path: str, fmt: str) -> DataFrame:
    """`df` written in a format and read back with its own schema."""
    options = {"header": "true"} if fmt == "csv" else {}
    df.write.mode("overwrite").format(fmt).options(**options).save(path)
    return df.sparkSession.read.format(fmt).options(**options).schema(df.schema).load(path)


def lenient_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """JSON lines; one that can't be read has nulls and stands in `_corrupt_record`."""
    return spark.read.schema(f"{schema}, _corrupt_record string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").json(path)


def archives(spark: SparkSession, path: str) -> DataFrame:
    """Crawl archives, a row each: path, length, content."""
    return spark.read.format("binaryFile").load(path).select("path", "length", "content")


def write_round(df: DataFrame, path: str, i: int) -> str:
    """A round's state, in a folder of its own; writing it again replaces it."""
    folder = f"{path}/round={i}"
    df.write.mode("overwrite").parquet(folder)
    return folder


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """A table bucketed and sorted by `key`: joins and sums on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
    return df.sparkSession.table(name)


def write_partitioned(df: DataFrame, path: str, *keys: str) -> DataFrame:
    """Parquet with a folder per key value; rewriting replaces only the values that `df` has."""
    df.repartition(*keys).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*keys).parquet(path)
    return partitioned(df.sparkSession, path)


def bounded(df: DataFrame, most_bytes: int) -> DataFrame:
    """`df` marked for broadcast if its estimated size stays within `most_bytes`, else as it is."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return F.broadcast(df) if size <= most_bytes else df
