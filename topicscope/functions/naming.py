"""Names as token documents and the likeness of two names, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

#: Endings that are words of their own.
SUFFIXES = "key|id|date|no|cd"
METHODS = ("edit", "token", "trigram", "hybrid")


def stripped(name: Column) -> Column:
    """Without a prefix of one or two letters."""
    return F.regexp_replace(name, "^[a-z]{1,2}_", "")


def with_stripped(schema: DataFrame) -> DataFrame:
    """Adds ``plain``: the column name, without its prefix where all columns of the table have the same one."""
    prefix = F.regexp_extract("col", "^([a-z]{1,2}_)", 1)
    by = Window.partitionBy("tab")
    shared = (F.min(prefix).over(by) == F.max(prefix).over(by)) & (F.min(prefix).over(by) != "")
    return schema.withColumn("plain", F.when(shared, stripped(F.col("col"))).otherwise(F.col("col")))


def words(name: Column) -> Column:
    """The lower-case tokens of a name: parts between underscores, camel humps, digits, and known endings.

    ``orderkey`` gives order, key; ``InvoiceID`` gives invoice, id.
    """
    humps = F.regexp_replace(F.regexp_replace(name, "([a-z0-9])([A-Z])", "$1_$2"), "([A-Z]+)([A-Z][a-z])", "$1_$2")
    digits = F.regexp_replace(F.regexp_replace(humps, "([A-Za-z])([0-9])", "$1_$2"), "([0-9])([A-Za-z])", "$1_$2")
    endings = F.regexp_replace(F.lower(digits), f"([a-z]{{2,}})({SUFFIXES})(_|$)", "$1_$2$3")
    return F.filter(F.split(endings, "[^a-z0-9]+"), lambda x: x != "")


def _overlap(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(a, b))
    return F.when(union > 0, F.size(F.array_intersect(a, b)) / union).otherwise(0.0)


def trigrams(name: Column) -> Column:
    padded = F.concat(F.lit("  "), name, F.lit(" "))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(padded) - 2), lambda i: F.substr(padded, i, F.lit(3))))


def name_sim(a: Column, b: Column, method: str = "edit") -> Column:
    """The likeness of two names, from 0 to 1: ``edit`` (default), ``token``, ``trigram``, or ``hybrid``, the largest of these."""
    edit = F.greatest(F.lit(0.0), 1 - F.levenshtein(a, b) / F.greatest(F.length(a), F.length(b), F.lit(1)))
    kinds = {"edit": lambda: edit, "token": lambda: _overlap(F.array_distinct(words(a)), F.array_distinct(words(b))), "trigram": lambda: _overlap(trigrams(a), trigrams(b))}
    if method == "hybrid":
        return F.greatest(*(k() for k in kinds.values()))
    return kinds[method]()
