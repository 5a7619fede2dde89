"""Experts' partitions of the given tables, fixed before any result was looked at."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..sources.catalog import CUTS

FINE = {
    "geography": ("region", "nation"), "party": ("customer", "supplier"), "trade": ("part", "orders", "lineitem"), "activity": ("events",),
    "corpus": ("documents", "labels", "benchmark", "pages", "conversations"), "vectors": ("embeddings",),
}
COARSE = {
    "sales": ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"), "activity": ("events",),
    "corpus": ("documents", "labels", "benchmark", "pages", "conversations", "embeddings"),
}


def expert(name: str) -> dict[str, str]:
    """tab -> topic of one expert: fine6, coarse3, split_source or split_topic."""
    if name in ("fine6", "coarse3"):
        return {t: k for k, ts in (FINE if name == "fine6" else COARSE).items() for t in ts}
    fine = expert("fine6")
    return {cut: s if name == "split_source" else fine[s] for s, cuts in CUTS.items() for cut in cuts}


def gold_frame(spark: SparkSession, name: str, tables: list[str] | None = None) -> DataFrame:
    rows = [(t, k) for t, k in sorted(expert(name).items()) if tables is None or t in tables]
    return spark.createDataFrame(rows, "tab string, topic string")
