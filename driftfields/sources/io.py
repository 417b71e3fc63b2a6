"""Sources and sinks of points and models."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from driftfields.operators.store import shared_root


def read_points(spark: SparkSession, path: str, columns: list[str], where: str | None = None) -> DataFrame:
    """Parquet scan; the filter and the columns reach the reader."""
    df = spark.read.parquet(path)
    return (df.where(where) if where else df).select(*columns)


def read_text_points(spark: SparkSession, path: str, schema: str, fmt: str) -> DataFrame:
    """CSV or JSON lines by an explicit schema; unreadable rows keep their text in _bad."""
    return spark.read.format(fmt).schema(f"{schema}, _bad string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad").load(path)


def stream_points(spark: SparkSession, path: str, schema: T.StructType | str, files: int = 4) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def text_round_trip(df: DataFrame) -> DataFrame:
    """df written and read as CSV and JSON lines: fmt and the rows that differ."""
    spark, out = df.sparkSession, None
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema.fields)
    for fmt in ("csv", "json"):
        path = f"{shared_root(spark)}/text-{uuid.uuid4().hex}"
        df.write.format(fmt).save(path)
        back = read_text_points(spark, path, schema, fmt)
        key = df.columns[0]
        one = back.agg(F.count(key).alias("n"), F.sum(key).alias("key_sum"), F.count("_bad").alias("bad")).select(F.lit(fmt).alias("fmt"), "n", "key_sum", "bad")
        out = one if out is None else out.union(one)
    return out


def write_blocks(df: DataFrame, path: str) -> None:
    """One folder per block, so that a later read prunes by block."""
    df.write.mode("overwrite").partitionBy("block_id").parquet(path)


def write_quarantine(bad: DataFrame, path: str) -> None:
    bad.write.mode("append").parquet(path)


def idempotent_sink(path: str):
    """A foreachBatch function: a batch that runs twice overwrites its own folder."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write
