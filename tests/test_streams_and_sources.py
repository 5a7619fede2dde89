"""Streams against batches, late rows, and the ways in and out of a catalog."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from topicscope.functions import naming, udfs
from topicscope.plans import discover, views
from topicscope.sources import formats
from topicscope.sources.catalog import STAR, Catalog, family
from topicscope.sources.datasource import load_catalog
from topicscope.streaming import upkeep


@pytest.fixture()
def days(spark, small, tmp_path):
    """The events as a file for each of ten days, the third of which is delivered last."""
    events = spark.read.parquet(f"{small}/events.parquet").where("ts < '2024-01-11'")
    folder = tmp_path / "days"
    (folder / "events.parquet").mkdir(parents=True)
    for k, d in enumerate([0, 1, 3, 4, 5, 6, 7, 8, 9, 2]):
        lo = dt.datetime(2024, 1, 1) + dt.timedelta(days=d)
        part = events.where((F.col("ts") >= F.lit(str(lo)).cast("timestamp_ntz")) & (F.col("ts") < F.lit(str(lo + dt.timedelta(days=1))).cast("timestamp_ntz")))
        part.toPandas().to_parquet(folder / "events.parquet" / f"{k:02d}.parquet", coerce_timestamps="us")
    return str(folder), events


def test_stream_equals_batch(spark, days):
    folder, events = days
    out = upkeep.collected(upkeep.per_window(upkeep.event_stream(spark, folder), "1 day"), "complete")
    want = {(r.d, r.event_type): r.n for r in events.groupBy(F.date_format("ts", "yyyy-MM-dd").alias("d"), "event_type").agg(F.count("*").alias("n")).collect()}
    assert {(r.d, r.event_type): r.n for r in out.select(F.date_format("start", "yyyy-MM-dd").alias("d"), "event_type", "n").collect()} == want


def test_late_rows_are_left_out_behind_the_watermark(spark, days):
    folder, events = days
    windows = upkeep.per_window(upkeep.event_stream(spark, folder).withWatermark("at", "2 days"), "1 day")
    found = {r.d for r in upkeep.collected(windows).select(F.date_format("start", "yyyy-MM-dd").alias("d")).collect()}
    assert "2024-01-03" not in found and {"2024-01-01", "2024-01-02", "2024-01-04"} <= found


def test_state_and_sketches_follow_the_stream(spark, days):
    folder, events = days
    state = upkeep.collected(upkeep.running_profile(upkeep.event_stream(spark, folder)), "update").groupBy("event_type").agg(F.max("n").alias("n"))
    assert {r.event_type: r.n for r in state.collect()} == {r.event_type: r["count"] for r in events.groupBy("event_type").count().collect()}
    kept = {r.col: r.estimate for r in upkeep.keep_sketches(upkeep.event_stream(spark, folder), ("event_id", "user_id")).collect()}
    assert kept["event_id"] == pytest.approx(events.count(), rel=0.05)


def test_data_source_and_formats(spark, small):
    c = Catalog.from_parquet(spark, small, STAR)
    assert sorted(map(tuple, load_catalog(spark, c).collect())) == sorted(map(tuple, c.schema_rows().collect()))
    nation = c.tables["nation"]
    for kind in ("csv", "json", "orc", "parquet"):
        back = formats.read(spark, formats.write(nation, kind, "t"), kind, "n_nationkey int, n_name string, n_regionkey int" if kind in ("csv", "json") else None)
        assert back.exceptAll(nation).isEmpty() and back.count() == nation.count()
    with pytest.raises(ValueError):
        formats.read(spark, "x", "xls")


def test_families():
    from pyspark.sql import types as T

    assert [family(x) for x in (T.LongType(), T.DoubleType(), T.StringType(), T.TimestampNTZType(), T.BooleanType(), T.ArrayType(T.LongType()))] == ["integer", "decimal", "textual", "date", "boolean", "unsupported"]


def test_python_and_native_tokens_agree(spark):
    names = ["InvoiceID", "l_orderkey", "XMLFile2Row", "customer_name", "id", "", "a__b", "shipdate"]
    rows = spark.createDataFrame([(n,) for n in names], "n string").select("n", naming.words(F.col("n")).alias("w")).collect()
    assert {r.n: r.w for r in rows} == {n: udfs.split_name(n) for n in names}


def test_discovery_end_to_end(spark, small):
    found = discover.discover_topics(Catalog.from_parquet(spark, small))
    rows = found.topics().collect()
    assert len(rows) == 14 and {r.topic for r in rows} <= {r.tab for r in rows}
    again = discover.discover_topics(Catalog.from_parquet(spark, small))
    assert again.results == found.results
    views.register_views(found)
    assert spark.sql("SELECT sum(tables) AS n FROM topics").first().n == 14
    assert views.browse(spark, rows[0].topic).count() > 0
    with pytest.raises(ValueError):
        discover.make_clusterers([("names", "nothing")])
