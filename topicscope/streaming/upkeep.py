"""Profiles that follow a stream: windows, late rows, state, joins, and sketches kept up to date batch by batch.

Streams read files as they come and stop when all are read (``availableNow``), so the same plans serve for catching up and,
with another trigger, for running on. Times are timestamps without a zone and are taken as UTC.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.clustering import agglomerate
from ..sources.formats import fresh_path


def event_stream(spark: SparkSession, folder: str, files: int = 1) -> DataFrame:
    """The events as a stream, ``files`` of them a batch, with ``at`` as event time."""
    return _stream(spark, f"{folder}/events.parquet", "*", files)


def events_in_files(spark: SparkSession, folder: str, parts: int = 4) -> DataFrame:
    """The events as a stream of ``parts`` batches in the order of time; every fiftieth event id comes late, with the last batch."""
    events, path = spark.read.parquet(f"{folder}/events.parquet"), fresh_path(spark, "events")
    at = F.unix_micros(F.to_timestamp_ntz(F.col("ts").cast("string")).cast("timestamp")) / 1e6
    low, high = events.agg(F.min(at), F.max(at)).first()
    part = F.floor((at - low) / (high - low + 1) * parts) if low is not None else F.lit(0)
    dealt = events.withColumn("__part", F.when(F.col("event_id") % 50 == 0, parts - 1).otherwise(part))
    for i in range(parts):  # one file after the other, as a stream takes them by age
        dealt.where(F.col("__part") == i).drop("__part").coalesce(1).write.mode("append").parquet(path)
    return _stream(spark, path, "", 1)


def _stream(spark: SparkSession, path: str, pattern: str, files: int) -> DataFrame:
    schema = spark.read.parquet(path).schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path + pattern)
    return rows.withColumn("at", F.timestamp_micros(F.unix_micros(F.to_timestamp_ntz(F.col("ts").cast("string")).cast("timestamp"))))


def drained(stream: DataFrame, mode: str, each: Callable[[DataFrame, int], None]) -> None:
    """Runs a stream until its input is used up; the checkpoint lies in the shared folder."""
    spark = stream.sparkSession
    run = stream.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", fresh_path(spark, "stream")).trigger(availableNow=True).start()
    run.awaitTermination()


def collected(stream: DataFrame, mode: str = "append") -> DataFrame:
    """What a stream put out: all batches (append, update), or the last one's table (complete)."""
    spark = stream.sparkSession
    path = fresh_path(spark, "sink")
    schema = stream.schema
    spark.createDataFrame([], schema).write.parquet(path)

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(path)

    drained(stream, mode, each)
    return spark.read.schema(schema).parquet(path)


def per_window(stream: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Rows and mean value of each type in tumbling or sliding windows."""
    w = F.window("at", size, slide) if slide else F.window("at", size)
    return stream.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sessions(stream: DataFrame, gap: str) -> DataFrame:
    return stream.groupBy(F.session_window("at", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def deduplicated(stream: DataFrame, late: str = "2 days") -> DataFrame:
    """Each event id once, remembered for as long as rows may be late."""
    return stream.withWatermark("at", late).dropDuplicatesWithinWatermark(["event_id"])


def running_profile(stream: DataFrame) -> DataFrame:
    """Per type the rows, least and greatest value so far, in state that each batch updates."""
    def follow(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, low, high = state.get if state.exists else (0, float("inf"), float("-inf"))
        for f in frames:
            v = f["value"].dropna()
            n += len(f)
            if len(v):
                low, high = min(low, float(v.min())), max(high, float(v.max()))
        state.update((n, low, high))
        yield pd.DataFrame([(key[0], n, low, high)], columns=["event_type", "n", "low", "high"])

    out = "event_type string, n long, low double, high double"
    return stream.select("event_type", "value").groupBy("event_type").applyInPandasWithState(follow, out, "n long, low double, high double", "update", GroupStateTimeout.NoTimeout)


def followed_by(stream: DataFrame, other: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Pairs of a user's events, the second at most ``within`` after the first: an interval join of two streams with bounded state."""
    a = stream.where(F.col("event_type") == first).select(F.col("user_id").alias("u1"), F.col("event_id").alias("first_id"), F.col("at").alias("t1")).withWatermark("t1", late)
    b = other.where(F.col("event_type") == then).select(F.col("user_id").alias("u2"), F.col("event_id").alias("then_id"), F.col("at").alias("t2")).withWatermark("t2", late)
    return a.join(b, F.expr(f"u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}")).select("first_id", "then_id")


def keep_sketches(stream: DataFrame, columns: tuple[str, ...], lg_k: int = 12) -> DataFrame:
    """col, estimate after the stream: each batch's sketches are united with those kept so far, a row for each column."""
    spark, path = stream.sparkSession, fresh_path(stream.sparkSession, "sketches")
    held: dict[str, str] = {}

    def each(batch: DataFrame, number: int) -> None:
        one = batch.agg(*[F.theta_sketch_agg(F.col(c).cast("string"), lg_k).alias(c) for c in columns])
        rows = one.select(F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(c).alias("sketch")) for c in columns])).alias("x")).select("x.*")
        if "now" in held:
            before = spark.read.parquet(held["now"]).withColumnRenamed("sketch", "kept")
            rows = rows.join(before, "col").select("col", F.theta_union("sketch", "kept").alias("sketch"))
        target = f"{path}/{number}"
        rows.write.mode("overwrite").parquet(target)
        held["now"] = target

    drained(stream, "append", each)
    if "now" not in held:
        return spark.createDataFrame([], "col string, estimate long")
    return spark.read.parquet(held["now"]).select("col", F.theta_sketch_estimate("sketch").alias("estimate"))


def keep_topics(stream: DataFrame, item: str, value: str, drift: float = 0.1, linkage: str = "average", lg_k: int = 12) -> DataFrame:
    """item, cluster, batches, reclustered: items clustered by the values they hold, again whenever an item's sketched number of values has changed by more
    than the share ``drift`` since the last time (or an item is new). Between these the sketches alone are kept up to date."""
    spark, path = stream.sparkSession, fresh_path(stream.sparkSession, "topics")
    held: dict = {"batches": 0, "reclustered": 0, "sizes": {}, "labels": {}}

    def each(batch: DataFrame, number: int) -> None:
        now = batch.where(F.col(item).isNotNull()).groupBy(F.col(item).cast("string").alias("item")).agg(F.theta_sketch_agg(F.col(value).cast("string"), lg_k).alias("sketch"))
        if "path" in held:
            before = spark.read.parquet(held["path"]).withColumnRenamed("sketch", "kept")
            both = F.when(F.col("kept").isNull(), F.col("sketch")).when(F.col("sketch").isNull(), F.col("kept")).otherwise(F.theta_union("sketch", "kept"))
            now = now.join(before, "item", "full").select("item", both.alias("sketch"))
        now.write.mode("overwrite").parquet(f"{path}/{number}")
        held["path"], held["batches"] = f"{path}/{number}", held["batches"] + 1
        sketches = spark.read.parquet(held["path"])
        sizes = {r["item"]: r["n"] for r in sketches.select("item", F.theta_sketch_estimate("sketch").alias("n")).collect()}  # a row per item
        if any(abs(n - held["sizes"].get(x, 0)) > drift * held["sizes"].get(x, 0) for x, n in sizes.items()):
            a, b = (sketches.select(F.col("item").alias(k), F.col("sketch").alias(f"s{k}")) for k in "ab")
            likeness = F.theta_sketch_estimate(F.theta_intersection("sa", "sb")) / F.theta_sketch_estimate(F.theta_union("sa", "sb"))
            pairs = [(r["a"], r["b"], min(1.0, r["sim"] or 0.0)) for r in a.join(b, F.col("a") < F.col("b")).select("a", "b", likeness.alias("sim")).collect()]
            held.update(sizes=sizes, labels=agglomerate(sorted(sizes), pairs, linkage).labels, reclustered=held["reclustered"] + 1)

    drained(stream, "append", each)
    return spark.createDataFrame([(x, c, held["batches"], held["reclustered"]) for x, c in held["labels"].items()], "item string, cluster string, batches int, reclustered int")
