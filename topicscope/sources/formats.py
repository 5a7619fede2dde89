"""Readers and writers that a catalog comes from and goes to; files lie in the shared folder."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from .shared import shared_folder

FORMATS = ("csv", "json", "orc", "parquet", "text")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def read(spark: SparkSession, path: str, kind: str, schema: str | None = None, **options: str) -> DataFrame:
    """A table from files; without ``schema`` it is inferred where the format does not carry one."""
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind}")
    reader = spark.read.options(**({"header": "true"} if kind == "csv" else {}), **options)
    if schema:
        reader = reader.schema(schema)
    elif kind == "csv":
        reader = reader.option("inferSchema", "true")
    return reader.format(kind).load(path)


def write(df: DataFrame, kind: str, name: str, partition_by: tuple[str, ...] = (), mode: str = "error", path: str | None = None) -> str:
    """Writes to a new folder (or to ``path``) and returns it."""
    target = path or fresh_path(df.sparkSession, name)
    writer = df.write.mode(mode).format(kind).options(**({"header": "true"} if kind == "csv" else {}))
    (writer.partitionBy(*partition_by) if partition_by else writer).save(target)
    return target


def write_bucketed(df: DataFrame, table: str, buckets: int, *keys: str) -> None:
    """A table whose joins and sums on ``keys`` need no shuffle; its files lie in a folder of their own, so an older one is not in the way."""
    df.sparkSession.sql(f"DROP TABLE IF EXISTS {table}")
    df.write.bucketBy(buckets, *keys).sortBy(*keys).format("parquet").option("path", fresh_path(df.sparkSession, table)).saveAsTable(table)
