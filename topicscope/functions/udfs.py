"""Functions of names in Python's forms: scalar, vectorised, aggregate and table functions, callable from SQL."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, pandas_udf, udf, udtf

SUFFIX = re.compile("([a-z]{2,})(key|id|date|no|cd)(_|$)")


def split_name(name: str | None) -> list[str]:
    """The tokens of a name, as ``functions.naming.words`` gives them.

    >>> split_name("InvoiceID"), split_name("l_orderkey")
    (['invoice', 'id'], ['l', 'order', 'key'])
    """
    humps = re.sub("([A-Z]+)([A-Z][a-z])", r"\1_\2", re.sub("([a-z0-9])([A-Z])", r"\1_\2", name or ""))
    digits = re.sub("([0-9])([A-Za-z])", r"\1_\2", re.sub("([A-Za-z])([0-9])", r"\1_\2", humps))
    return [x for x in re.split("[^a-z0-9]+", SUFFIX.sub(r"\1_\2\3", digits.lower())) if x]


@udf(T.IntegerType())
def token_count(name):
    return len(split_name(name))


@pandas_udf(T.DoubleType())
def token_overlap(a: pd.Series, b: pd.Series) -> pd.Series:
    """Shared tokens over all tokens of two names."""
    def one(x: str, y: str) -> float:
        p, q = set(split_name(x)), set(split_name(y))
        return len(p & q) / len(p | q) if p | q else 0.0

    return pd.Series([one(x, y) for x, y in zip(a, b, strict=True)])


@arrow_udf(T.IntegerType())
def name_length(a: pa.Array) -> pa.Array:
    return pc.utf8_length(a).cast(pa.int32())


@pandas_udf(T.DoubleType())
def mean_length(v: pd.Series) -> float:
    """An aggregate: the mean length of names."""
    return float(v.str.len().mean())


@udtf(returnType=T.StructType([T.StructField("token", T.StringType()), T.StructField("place", T.IntegerType())]))
class NameTokens:
    """A row for each token of a name."""

    def eval(self, name: str) -> Iterator[tuple[str, int]]:
        yield from ((t, i) for i, t in enumerate(split_name(name)))


def register_functions(spark: SparkSession) -> None:
    spark.udf.register("token_count", token_count)
    spark.udf.register("token_overlap", token_overlap)
    spark.udtf.register("name_tokens", NameTokens)
    spark.udf.register("mean_length", mean_length)
