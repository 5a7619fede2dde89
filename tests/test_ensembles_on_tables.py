"""Votes and their aggregations follow the tables they are asked about, empty ones included."""

import duckdb
import pytest
from pyspark.sql import functions as F

from topicscope.queries import ORACLES, QUERIES
from topicscope.sources.catalog import GIVEN

KEYS = ["a01_votes", "a01_weighted_votes", "a02_disagreement", "a02_worked_disagreement", "a03_exhaustive_search", "a04_worked_meta", "a05_worked_meta_average", "a05_worked_meta_complete", "a06_majority_average", "a01_votes_given", "a02_disagreement_given"]


@pytest.fixture(scope="module")
def odd(spark, small, tmp_path_factory):
    """The given tables, but two that are empty, one of three rows whose last column holds nothing, and one whose columns hold nothing at all."""
    folder = str(tmp_path_factory.mktemp("odd"))
    for t in GIVEN:
        df = spark.read.parquet(f"{small}/{t}.parquet")
        if t in ("customer", "benchmark"):
            df = df.limit(0)
        if t == "lineitem":
            df = df.limit(3).withColumn("l_shipdate", F.lit(None).cast("timestamp"))
        if t == "labels":
            df = df.select(*(F.lit(None).cast(f.dataType).alias(f.name) for f in df.schema))
        df.coalesce(1).write.parquet(f"{folder}/{t}.parquet")
    return folder


def both(spark, folder, key):
    """The query's rows, after a comparison with its SQL."""
    c = duckdb.connect()
    for t in GIVEN:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{folder}/{t}.parquet{'' if folder.startswith('/root') else '/*.parquet'}')")
    got = c.execute(ORACLES[key])
    names = [d[0] for d in got.description]
    rows = sorted(tuple(r[n] for n in names) for r in QUERIES[key](spark, folder).collect())
    assert rows == sorted(got.fetchall())
    return rows


@pytest.mark.parametrize("key", KEYS)
def test_results_follow_the_tables(spark, small, odd, key):
    assert both(spark, small, key) != both(spark, odd, key)
