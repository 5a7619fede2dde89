"""Topics as views and functions for SQL users, and browsing from topic to table to column."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..functions.udfs import register_functions
from .discover import Discovery


def register_views(found: Discovery) -> None:
    """The views ``topics``, ``topic_members``, ``topic_representatives`` and ``topic_columns``, and the SQL functions."""
    catalog = found.model.catalog
    topics = found.topics()
    topics.groupBy("topic").count().withColumnRenamed("count", "tables").createOrReplaceTempView("topics")
    topics.createOrReplaceTempView("topic_members")
    found.representatives(3).createOrReplaceTempView("topic_representatives")
    topics.join(catalog.schema_rows(), "tab").createOrReplaceTempView("topic_columns")
    register_functions(catalog.spark)


def browse(spark: SparkSession, topic: str) -> DataFrame:
    """Tables and columns of a topic, from the registered views."""
    return spark.sql("SELECT tab, col, type FROM topic_columns WHERE topic = :topic ORDER BY tab, position", {"topic": topic})
