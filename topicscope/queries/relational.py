"""Queries of the surrounding operators, sources, sinks, functions and streams (O)."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, StringType

from ..functions import udfs
from ..operators.profile import profile_columns
from ..sources import formats
from ..sources.catalog import Catalog
from ..sources.datasource import load_catalog
from ..streaming import upkeep
from . import sqltext as q
from .registry import add, query

C = F.col


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def on(name: str, f: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: f(t(s, d, name))


def on2(one: str, two: str, f: Callable[[DataFrame, DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: f(t(s, d, one), t(s, d, two))


def day(c) -> Column:
    return F.date_format(c, "yyyy-MM-dd")


# sources and sinks
add("o01_pruned_scan", on("lineitem", lambda x: x.select("l_orderkey", "l_quantity").where("l_quantity > 45")), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45")
for _k, _schema in (("csv", "n_nationkey int, n_name string, n_regionkey int"), ("json", "n_nationkey int, n_name string, n_regionkey int"), ("orc", None), ("parquet", None)):
    add(f"o02_round_trip_{_k}", lambda s, d, k=_k, h=_schema: formats.read(s, formats.write(t(s, d, "nation"), k, "nation"), k, h), "SELECT * FROM nation")
add("o02_text_lines", lambda s, d: formats.read(s, formats.write(t(s, d, "region").select(C("r_name").alias("value")), "text", "region"), "text"), "SELECT r_name AS value FROM region")
add("o02_inferred_csv", lambda s, d: formats.read(s, formats.write(t(s, d, "region"), "csv", "region"), "csv"), "SELECT * FROM region")


@query("o03_session_catalog", "SELECT 'region' AS tab, 'r_name' AS col UNION ALL SELECT 'region', 'r_regionkey'")
def session_catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A database of the session as a catalog."""
    spark.sql("CREATE DATABASE IF NOT EXISTS scope_check")
    spark.sql("DROP TABLE IF EXISTS scope_check.region")
    path = formats.write(t(spark, sf_dir, "region"), "parquet", "region")
    spark.catalog.createTable("scope_check.region", path=path, source="parquet")
    return Catalog.from_database(spark, "scope_check").schema_rows().select("tab", "col")


@query("o04_partitioned_sink", "SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY ALL")
def partitioned_sink(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = formats.write(t(spark, sf_dir, "orders"), "parquet", "orders", ("o_orderstatus",))
    return spark.read.parquet(path).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query("o04_append_and_overwrite", "SELECT r_regionkey, r_name, 2::BIGINT AS n FROM region")
def append_sink(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = t(spark, sf_dir, "region")
    path = formats.write(r, "json", "region")
    formats.write(r, "json", "region", mode="overwrite", path=path)
    formats.write(r, "json", "region", mode="append", path=path)
    return spark.read.schema(r.schema).json(path).groupBy("r_regionkey", "r_name").agg(F.count("*").alias("n"))


@query("o04_bucketed_join", "SELECT o_orderstatus, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY ALL")
def bucketed_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two tables bucketed alike: the join reads them side by side without a shuffle."""
    formats.write_bucketed(t(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus"), "scope_orders", 8, "o_orderkey")
    formats.write_bucketed(t(spark, sf_dir, "lineitem").select("l_orderkey"), "scope_lines", 8, "l_orderkey")
    o, line = spark.table("scope_orders"), spark.table("scope_lines")
    return o.join(line, C("o_orderkey") == C("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


# projection and filters
add("o05_project", on("orders", lambda x: x.select("o_orderkey", C("o_custkey").alias("customer"), F.round(C("o_totalprice") * 1.1, 4).alias("with_tax"), F.floor("o_totalprice").cast("int").alias("whole"))), "SELECT o_orderkey, o_custkey AS customer, round(o_totalprice * 1.1, 4) AS with_tax, floor(o_totalprice)::INT AS whole FROM orders")
add("o06_filters", on("part", lambda x: x.where(C("p_size").between(5, 20) & C("p_brand").isin("Brand#1", "Brand#2", "Brand#3") & (C("p_name").like("%ring%") | C("p_type").rlike("^(ECO|PRO)")) & C("p_name").isNotNull())), "SELECT * FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#1', 'Brand#2', 'Brand#3') AND (p_name LIKE '%ring%' OR regexp_matches(p_type, '^(ECO|PRO)')) AND p_name IS NOT NULL")
add("o06_null_tests", on2("documents", "labels", lambda a, b: a.join(b, "doc_id", "left").select(F.count_if(C("quality").isNull()).alias("none"), F.count_if(~C("quality").eqNullSafe(F.lit(1))).alias("not_one"))), "SELECT count(*) FILTER (WHERE quality IS NULL) AS none, count(*) FILTER (WHERE quality IS DISTINCT FROM 1) AS not_one FROM documents LEFT JOIN labels USING (doc_id)")

# joins
#: Bytes of a table that is sent to all tasks; the driver holds it three times over while it is made.
MOST_SENT = 64 << 20


def sent_if_small(df: DataFrame, most: int = MOST_SENT) -> DataFrame:
    """The table, sent to all tasks where its counted rows take no more than ``most`` bytes; else the engine chooses the join."""
    row = 16 + sum(24 if isinstance(f.dataType, (StringType, BinaryType)) else 8 for f in df.schema.fields)
    return df.hint("broadcast") if df.count() * row <= most else df


def inner_join(o: DataFrame, x: DataFrame, hint: str | None) -> DataFrame:
    o = o.select("o_orderkey", "o_orderpriority")
    o = sent_if_small(o) if hint == "broadcast" else o.hint(hint) if hint else o
    return x.join(o, C("l_orderkey") == C("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


for _h in (None, "broadcast", "merge", "shuffle_hash"):
    add(
        f"o07_inner_join_{_h or 'chosen'}", lambda s, d, h=_h: inner_join(t(s, d, "orders"), t(s, d, "lineitem"), h),
        "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL",
    )
add("o07_star_join", lambda s, d: t(s, d, "customer").join(F.broadcast(t(s, d, "nation").join(F.broadcast(t(s, d, "region")), C("n_regionkey") == C("r_regionkey"))), C("c_nationkey") == C("n_nationkey")).groupBy("r_name").agg(F.count("*").alias("n")), "SELECT r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
for _h in ("left", "right", "full"):
    add(f"o08_{_h}_join", on2("documents", "labels", lambda a, b, h=_h: a.join(b, a.doc_id == b.doc_id, h).select(a.doc_id.alias("d"), b.doc_id.alias("l"), "quality")), f"SELECT a.doc_id AS d, b.doc_id AS l, quality FROM documents a {_h.upper()} JOIN labels b ON a.doc_id = b.doc_id")
add("o09_semi_join", on2("documents", "labels", lambda a, b: a.join(b.where("toxic = 1"), "doc_id", "left_semi").select("doc_id", "lang")), "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")
add("o09_anti_join", on2("documents", "labels", lambda a, b: a.join(b, "doc_id", "left_anti").select("doc_id", "lang")), "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
add("o10_cross_join", on2("region", "nation", lambda a, b: a.crossJoin(b).select("r_name", "n_name")), "SELECT r_name, n_name FROM region, nation")
add("o10_theta_join", on2("nation", "region", lambda a, b: a.join(b, C("n_regionkey") < C("r_regionkey")).select("n_name", "r_name")), "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey < r_regionkey")


#: Pairs and left rows that one task of a range join gets at most, about; rows of equal values that are gathered at once; left and right rows of a block.
PAIRS, LEFT, LIST, BLOCKS = 1 << 27, 1 << 15, 1 << 18, (8, 128)


def in_blocks(frame: DataFrame, by: list[Column], rows: Column, most: int) -> DataFrame:
    """Rows of a bucket that have equal values ``by``, as blocks of ``most`` at most: an array of their other columns, ``rows``; null ones stay."""
    slot = F.pmod(F.xxhash64(rows), F.ceil(C("of") / LIST)).alias("slot")
    lists = frame.groupBy("bucket", "parts", *by, slot).agg(F.collect_list(F.struct(rows.alias("row"))).alias("list"))
    starts = F.sequence(F.lit(1), F.size("list"), F.lit(most))
    return lists.withColumn("start", F.explode(starts)).withColumn("block", F.slice("list.row", C("start"), most)).drop("list")


def range_join(left: DataFrame, right: DataFrame, key: str, low: str, high: str, width: int) -> DataFrame:
    """Left rows with the right rows whose interval of days holds them: both sides are dealt into buckets of ``width`` days, then compared exactly.

    Buckets are counted first. Rows of buckets that the other side lacks are not shuffled; a bucket of many pairs is shared out: its left rows
    are dealt into parts, and its right rows go to each of them. What is compared are distinct values: rows of one key, or of one interval, stay
    together in blocks, and only blocks that meet become rows. All rows of a right block follow each left row of a left block, so that the same
    few right rows come again and again, which column formats store in a fraction of the space.
    """
    days = lambda c: F.datediff(F.to_date(c), F.lit("1990-01-01").cast("date"))
    a = left.withColumn("bucket", F.floor(days(key) / width))
    b = right.withColumn("bucket", F.explode(F.sequence(F.floor(days(low) / width), F.floor(days(high) / width))))
    n, m = (x.groupBy("bucket").agg(F.count("*").alias(c)) for x, c in ((a, "n"), (b, "m")))
    parts = n.join(m, "bucket").withColumn("parts", F.least("n", F.greatest(F.ceil(C("n") * C("m") / PAIRS), F.ceil(C("n") / LEFT))))
    tasks = parts.agg(F.coalesce(F.sum("parts"), F.lit(0))).first()[0]
    tasks = min(max(tasks, int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))), 100_000)
    others = [[c for c in x.columns if c not in by] or list(by) for x, by in ((left, [key]), (right, [low, high]))]
    one = [C(x[0]) if len(x) == 1 else F.struct(*x) for x in others]  # arrays of plain values take less than arrays of structs
    a = a.join(F.broadcast(parts.withColumnRenamed("n", "of")), "bucket")  # a row for each bucket that both have
    a = in_blocks(a, [C(key).alias("__key")], one[0], BLOCKS[0])
    a = a.withColumn("part", F.pmod(F.xxhash64("__key", "slot", "start"), C("parts"))).select("bucket", "part", "__key", C("block").alias("__left"))
    b = b.join(F.broadcast(parts.withColumnRenamed("m", "of")), "bucket")
    b = in_blocks(b, [C(low).alias("__low"), C(high).alias("__high")], one[1], BLOCKS[1])
    b = b.withColumn("part", F.explode(F.sequence(F.lit(0), C("parts") - 1))).select("bucket", "part", "__low", "__high", C("block").alias("__right"))
    met = b.repartition(tasks, "bucket", "part").join(a.repartition(tasks, "bucket", "part").hint("merge"), ["bucket", "part"])
    met = met.where(C("__key").between(C("__low"), C("__high"))).drop("bucket", "part")
    met = met.coalesce(tasks)  # no fewer tasks, but generated code of its own: the join's would hold the rows of all blocks that a block meets
    met = met.withColumn("__left", F.explode("__left")).withColumn("__right", F.explode("__right"))
    rest = [{c: C(item) if len(x) == 1 else C(item)[c] for c in x} for x, item in zip(others, ("__left", "__right"))]
    known = [{key: C("__key")}, {low: C("__low"), high: C("__high")}]
    return met.select(*((known[k] | rest[k])[c].alias(c) for k, x in enumerate((left, right)) for c in x.columns))


@query("o11_range_join", "SELECT o_orderkey, event_id FROM (SELECT o_orderkey, o_orderdate AS lo, o_orderdate + INTERVAL 2 DAY AS hi FROM orders) JOIN (SELECT event_id, ts - INTERVAL 8400 DAY AS shifted FROM events) ON shifted BETWEEN lo AND hi")
def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All orders and events, shifted so that they meet; buckets of a day, as more of the compared pairs meet in them than in wider ones."""
    o = t(spark, sf_dir, "orders").select("o_orderkey", C("o_orderdate").alias("lo"), F.expr("o_orderdate + INTERVAL 2 DAY").alias("hi"))
    e = t(spark, sf_dir, "events").select("event_id", F.expr("ts - INTERVAL 8400 DAY").alias("shifted"))
    return range_join(e, o, "shifted", "lo", "hi", 1).select("o_orderkey", "event_id")


def as_of(left: DataFrame, right: DataFrame, by: str, time: str, value: str) -> DataFrame:
    """Each left row with the last right value of the same key at or before its time: one union and one window, no range comparison."""
    a = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("__v"), F.lit(1).alias("__side"))
    cols = [C(c) if c in (by, time) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns]
    b = right.select(*cols, C(value).alias("__v"), F.lit(0).alias("__side"))
    w = Window.partitionBy(by).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn("last", F.last("__v", ignorenulls=True).over(w)).where("__side = 1").drop("__v", "__side")


@query("o12_as_of_join", "SELECT e.event_id, p.event_id AS last FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN (SELECT user_id, ts, event_id FROM events WHERE event_type = 'view') p ON e.user_id = p.user_id AND e.ts >= p.ts")
def as_of_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = t(spark, sf_dir, "events")
    buys = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    views = e.where("event_type = 'view'").select("user_id", "ts", C("event_id").alias("seen"))
    return as_of(buys, views, "user_id", "ts", "seen").select("event_id", "last")


add("o13_self_join", on("conversations", lambda x: x.alias("a").join(x.alias("b"), (C("a.conv_id") == C("b.conv_id")) & (C("a.turn") < C("b.turn"))).groupBy(C("a.conv_id").alias("conv_id")).agg(F.count("*").alias("pairs"))), "SELECT a.conv_id, count(*) AS pairs FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn < b.turn GROUP BY a.conv_id")

# aggregates
add("o14_aggregates", on("lineitem", lambda x: x.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"), F.round(F.avg("l_discount"), 6).alias("discount"), F.count_distinct("l_suppkey").alias("suppliers"))), "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity, round(avg(l_discount), 6) AS discount, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY ALL")
_SETS = {"rollup": "ROLLUP (l_returnflag, l_linestatus)", "cube": "CUBE (l_returnflag, l_linestatus)"}
for _k, _g in _SETS.items():
    add(f"o15_{_k}", on("lineitem", lambda x, k=_k: getattr(x, k)("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))), f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {_g}")


def in_sql(spark: SparkSession, sf_dir: str, names: tuple[str, ...], text: str) -> DataFrame:
    """Spark SQL over tables given as frames."""
    return spark.sql(text.format(**{n: f"{{{n}}}" for n in names}), **{n: t(spark, sf_dir, n) for n in names})


_GS = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"
add("o15_grouping_sets", lambda s, d: in_sql(s, d, ("lineitem",), _GS), _GS.format(lineitem="lineitem"))
add("o16_pivot", on("orders", lambda x: x.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")).na.fill(0)), "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O, count(*) FILTER (WHERE o_orderstatus = 'P') AS P FROM orders GROUP BY ALL")
add("o16_unpivot", on("labels", lambda x: x.unpivot("doc_id", ["quality", "toxic"], "what", "value")), "SELECT doc_id, 'quality' AS what, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
add("o17_statistics", on("lineitem", lambda x: x.agg(*[F.round(f, 6).alias(n) for n, f in (("mean", F.avg("l_quantity")), ("var", F.var_samp("l_quantity")), ("dev", F.stddev_samp("l_quantity")), ("cor", F.corr("l_quantity", "l_extendedprice")), ("cov", F.covar_samp("l_quantity", "l_discount")), ("med", F.median("l_extendedprice")), ("p90", F.percentile("l_extendedprice", 0.9)))])), "SELECT round(avg(l_quantity), 6) AS mean, round(var_samp(l_quantity), 6) AS var, round(stddev_samp(l_quantity), 6) AS dev, round(corr(l_quantity, l_extendedprice), 6) AS cor, round(covar_samp(l_quantity, l_discount), 6) AS cov, round(median(l_extendedprice), 6) AS med, round(quantile_cont(l_extendedprice, 0.9), 6) AS p90 FROM lineitem")
add("o17_mode", on("orders", lambda x: x.groupBy("o_orderstatus").agg(F.mode("o_orderpriority", True).alias("common"))), "SELECT o_orderstatus, common FROM (SELECT o_orderstatus, common, row_number() OVER (PARTITION BY o_orderstatus ORDER BY n DESC, common) AS k FROM (SELECT o_orderstatus, o_orderpriority AS common, count(*) AS n FROM orders GROUP BY ALL)) WHERE k = 1")


@query("o18_sketches", "SELECT true AS hll, true AS theta, true AS quantiles, true AS frequencies")
def sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether sketches stay within 5 % of exact values (the quantile within 2 ranks of 100; counts of the count-min sketch never too small)."""
    x = t(spark, sf_dir, "lineitem")
    s = x.agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("h"), F.theta_sketch_estimate(F.theta_sketch_agg("l_orderkey")).alias("t"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("l_extendedprice"), F.lit(0.5)).alias("k"), F.count_distinct("l_orderkey").alias("n"), F.percentile("l_extendedprice", F.array(F.lit(0.48), F.lit(0.52))).alias("p"), F.count_min_sketch("l_orderkey", F.lit(0.01), F.lit(0.95), F.lit(3)).isNotNull().alias("c"))
    near = lambda c: F.abs(C(c) - C("n")) <= 0.05 * C("n")
    return s.select(near("h").alias("hll"), near("t").alias("theta"), C("k").between(C("p")[0], C("p")[1]).alias("quantiles"), C("c").alias("frequencies"))


add("o19_collections", on("nation", lambda x: x.groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names"), F.max_by("n_name", "n_nationkey").alias("last"), F.min_by("n_name", "n_nationkey").alias("first"), F.size(F.collect_set("n_name")).alias("n"))), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names, max_by(n_name, n_nationkey) AS last, min_by(n_name, n_nationkey) AS first, count(DISTINCT n_name)::INT AS n FROM nation GROUP BY ALL")

# windows
def by_customer() -> Window:
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


def by_user() -> Window:
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


add("o20_ranks", on("orders", lambda x: x.select("o_orderkey", F.row_number().over(by_customer()).alias("rn"), F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("rk"), F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("dr"), F.ntile(4).over(by_customer()).alias("q"), F.round(F.percent_rank().over(by_customer()), 6).alias("pr"), F.round(F.cume_dist().over(by_customer()), 6).alias("cd"))), "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER p AS rk, dense_rank() OVER p AS dr, ntile(4) OVER w AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), p AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
add("o21_analytic", on("events", lambda x: x.select("event_id", F.lag("event_id").over(by_user()).alias("before"), F.lead("event_id", 2).over(by_user()).alias("second"), F.first("event_id").over(by_user()).alias("first"), F.nth_value("event_id", 2).over(by_user()).alias("nth"))), "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS second, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER w AS nth FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
add("o22_frames", on("orders", lambda x: x.select("o_orderkey", F.round(F.sum("o_totalprice").over(by_customer().rowsBetween(-2, 0)), 2).alias("three"), F.round(F.sum("o_totalprice").over(by_customer().rowsBetween(Window.unboundedPreceding, 0)), 2).alias("running"), F.count("*").over(Window.partitionBy("o_custkey").orderBy(F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date"))).rangeBetween(-90, 0)).alias("quarter"))), "SELECT o_orderkey, round(sum(o_totalprice) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS three, round(sum(o_totalprice) OVER (w ROWS UNBOUNDED PRECEDING), 2) AS running, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1990-01-01', o_orderdate::DATE) RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
add("o23_top_by_group", on("lineitem", lambda x: x.withColumn("k", F.row_number().over(Window.partitionBy("l_suppkey").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber", "l_partkey"))).where("k <= 3").select("l_suppkey", "l_extendedprice", "k")), "SELECT l_suppkey, l_extendedprice, k FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey) AS k FROM lineitem) WHERE k <= 3")
add("o23_limit_offset", on("orders", lambda x: x.orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(20).select("o_orderkey", "o_totalprice")), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")

# sets
_A, _B = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"
_keys = lambda a, b: (a.select(C("c_nationkey").alias("k")), b.select(C("s_nationkey").alias("k")))
for _k, _f, _s in (
    ("union_all", lambda x, y: x.unionAll(y), "UNION ALL"), ("union", lambda x, y: x.union(y).distinct(), "UNION"), ("intersect", lambda x, y: x.intersect(y), "INTERSECT"),
    ("intersect_all", lambda x, y: x.intersectAll(y), "INTERSECT ALL"), ("except", lambda x, y: x.subtract(y), "EXCEPT"), ("except_all", lambda x, y: x.exceptAll(y), "EXCEPT ALL"),
):
    add(f"o24_{_k}", on2("customer", "supplier", lambda a, b, f=_f: f(*_keys(a, b))), f"{_A} {_s} {_B}")
add("o24_union_by_name", on2("customer", "supplier", lambda a, b: a.select(C("c_custkey").alias("k"), C("c_name").alias("name")).unionByName(b.select(C("s_name").alias("name"), C("s_suppkey").alias("k"), C("s_acctbal").alias("balance")), allowMissingColumns=True)), "SELECT c_custkey AS k, c_name AS name, NULL::DOUBLE AS balance FROM customer UNION ALL SELECT s_suppkey, s_name, s_acctbal FROM supplier")

# subqueries
for _k, _n, _s in (
    ("scalar", ("orders",), "SELECT o_orderkey FROM {orders} WHERE o_totalprice > 1.9 * (SELECT avg(o_totalprice) FROM {orders})"),
    ("exists", ("customer", "orders"), "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')"),
    ("correlated", ("supplier",), "SELECT s_suppkey FROM {supplier} a WHERE s_acctbal = (SELECT max(b.s_acctbal) FROM {supplier} b WHERE b.s_nationkey = a.s_nationkey)"),
    ("common_table", ("nation", "region"), "WITH x AS (SELECT n_regionkey AS k, count(*) AS n FROM {nation} GROUP BY n_regionkey) SELECT r_name, n FROM {region} JOIN x ON k = r_regionkey"),
    ("recursive", ("region",), "WITH RECURSIVE x(k, n) AS (SELECT r_regionkey, 1 FROM {region} UNION ALL SELECT k, n + 1 FROM x WHERE n < 4) SELECT k, n FROM x"),
):
    add(f"o25_{_k}", lambda s, d, n=_n, x=_s: in_sql(s, d, n, x), _s.format(**{n: n for n in _n}))

# functions
add("o26_strings", on("part", lambda x: x.select("p_partkey", F.upper("p_name").alias("up"), F.split("p_name", " ")[0].alias("first"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("brand"), F.substring("p_type", 2, 3).alias("sub"), F.length(F.trim("p_name")).alias("len"), F.levenshtein("p_name", "p_type").alias("lev"), F.concat_ws("/", "p_brand", "p_type").alias("both"), F.reverse("p_name").alias("back"))), "SELECT p_partkey, upper(p_name) AS up, string_split(p_name, ' ')[1] AS first, regexp_extract(p_brand, '([0-9]+)', 1) AS brand, substring(p_type, 2, 3) AS sub, length(trim(p_name))::INT AS len, levenshtein(p_name, p_type)::INT AS lev, concat_ws('/', p_brand, p_type) AS both, reverse(p_name) AS back FROM part")
add("o26_soundex", on("nation", lambda x: x.select("n_name", F.soundex(F.regexp_replace("n_name", "[^A-Z]", "")).alias("code"))), "SELECT n_name, 'N350' AS code FROM nation")
add("o26_word_ngrams", on("benchmark", lambda x: x.select("item_id", F.split("text", " ").alias("w")).select("item_id", F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: F.array_join(F.slice("w", i, 3), " "))).alias("g")).groupBy("g").agg(F.count_distinct("item_id").alias("n"))), "WITH w AS (SELECT item_id, string_split(text, ' ') AS w FROM benchmark), g AS (SELECT item_id, unnest(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i+2], ' '))) AS g FROM w) SELECT g, count(DISTINCT item_id) AS n FROM g GROUP BY g")
add("o27_dates", on("orders", lambda x: x.select("o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), day(F.date_trunc("month", "o_orderdate")).alias("m"), F.datediff(F.lit("2000-01-01").cast("date"), F.to_date("o_orderdate")).alias("d"), day(F.add_months(F.to_date("o_orderdate"), 1)).alias("next"), F.dayofyear("o_orderdate").alias("doy"))), "SELECT o_orderkey, year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, date_diff('day', o_orderdate::DATE, DATE '2000-01-01')::INT AS d, strftime(o_orderdate::DATE + INTERVAL 1 MONTH, '%Y-%m-%d') AS next, dayofyear(o_orderdate)::INT AS doy FROM orders")
add("o28_math", on("lineitem", lambda x: x.select(F.round(F.ln("l_extendedprice"), 6).alias("ln"), F.round(F.sqrt("l_quantity"), 6).alias("root"), F.round(F.pow("l_discount", F.lit(2.0)), 6).alias("square"), F.greatest("l_tax", "l_discount").alias("more"), F.least("l_tax", "l_discount").alias("less"), F.floor(C("l_quantity") / 10).cast("int").alias("bin"), F.width_bucket("l_quantity", F.lit(0.0), F.lit(50.0), F.lit(5)).cast("int").alias("wb")).groupBy("bin", "wb").agg(F.count("*").alias("n"), F.round(F.sum("ln"), 3).alias("ln"), F.round(F.sum("root"), 3).alias("root"), F.round(F.sum("square"), 3).alias("square"), F.round(F.sum("more"), 3).alias("more"), F.round(F.sum("less"), 3).alias("less"))), "SELECT floor(l_quantity / 10)::INT AS bin, CASE WHEN l_quantity >= 50 THEN 6 ELSE floor(l_quantity / 10)::INT + 1 END AS wb, count(*) AS n, round(sum(round(ln(l_extendedprice), 6)), 3) AS ln, round(sum(round(sqrt(l_quantity), 6)), 3) AS root, round(sum(round(l_discount ** 2, 6)), 3) AS square, round(sum(greatest(l_tax, l_discount)), 3) AS more, round(sum(least(l_tax, l_discount)), 3) AS less FROM lineitem GROUP BY 1, 2")
_dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
add("o29_arrays", on("embeddings", lambda x: x.select("vec_id", F.round(F.sqrt(_dot(C("embedding"), C("embedding"))), 4).alias("norm"), F.size("embedding").alias("n"), F.size(F.filter("embedding", lambda v: v > 0)).alias("positive"), F.round(F.array_max("embedding").cast("double"), 6).alias("most"))), "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda v: v::DOUBLE * v::DOUBLE))), 4) AS norm, len(embedding)::INT AS n, len(list_filter(embedding, lambda v: v > 0))::INT AS positive, round(list_max(embedding)::DOUBLE, 6) AS most FROM embeddings")


@query("o29_cosine_to_first", "WITH f AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_cosine_similarity(embedding::DOUBLE[], e::DOUBLE[]), 4) AS cosine FROM embeddings, f")
def cosine_to_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = t(spark, sf_dir, "embeddings")
    first = F.broadcast(x.where("vec_id = 0").select(C("embedding").alias("e")))  # one row
    return x.crossJoin(first).select("vec_id", F.round(_dot(C("embedding"), C("e")) / F.sqrt(_dot(C("embedding"), C("embedding")) * _dot(C("e"), C("e"))), 4).alias("cosine"))


add("o30_maps", on("nation", lambda x: x.groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_name", "n_nationkey"))).alias("m")).select("n_regionkey", F.size(F.map_filter("m", lambda k, v: v % 2 == 0)).alias("even"), F.explode(F.map_filter("m", lambda k, v: v > 20)).alias("name", "k"))), "SELECT n.n_regionkey, (SELECT count(*)::INT FROM nation e WHERE e.n_regionkey = n.n_regionkey AND e.n_nationkey % 2 = 0) AS even, n_name AS name, n_nationkey AS k FROM nation n WHERE n_nationkey > 20")
add("o31_json", on("events", lambda x: x.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("k2"), F.to_json(F.struct("user_id")).alias("j"))), "SELECT event_id, json_extract(props, '$.k')::INT AS k, json_extract(props, '$.k')::INT AS k2, '{\"user_id\":' || user_id || '}' AS j FROM events")
add("o31_variant", on("events", lambda x: x.select("event_id", F.try_variant_get(F.parse_json("props"), "$.k", "int").alias("k"))), "SELECT event_id, json_extract(props, '$.k')::INT AS k FROM events")
add("o31_schema_of_json", on("events", lambda x: x.select(F.schema_of_json(F.lit('{"k": 1}')).alias("s")).limit(1)), "SELECT 'STRUCT<k: BIGINT>' AS s")
add("o32_urls_and_html", on("pages", lambda x: x.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("QUERY")).alias("query"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("links"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, nullif(regexp_extract(url, '\\?([^#]*)', 1), '') AS query, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::INT AS links, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")
add("o33_conditionals", on("lineitem", lambda x: x.select(F.when(C("l_quantity") > 40, "big").when(C("l_quantity") > 20, "middle").otherwise("small").alias("size"), F.nullif("l_returnflag", F.lit("N")).alias("flag"), F.coalesce(F.nullif("l_returnflag", F.lit("N")), F.lit("-")).alias("known")).groupBy("size", "flag", "known").agg(F.count("*").alias("n"))), "SELECT CASE WHEN l_quantity > 40 THEN 'big' WHEN l_quantity > 20 THEN 'middle' ELSE 'small' END AS size, nullif(l_returnflag, 'N') AS flag, coalesce(nullif(l_returnflag, 'N'), '-') AS known, count(*) AS n FROM lineitem GROUP BY ALL")
add("o34_hashes", on("documents", lambda x: x.select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"))), "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")
add("o34_engine_hashes", on("documents", lambda x: x.groupBy("text").agg(F.count_distinct(F.struct(F.xxhash64("text"), F.crc32(C("text").cast("binary")))).alias("hashes")).agg(F.count("*").alias("texts"), F.sum("hashes").alias("hashes"))), "SELECT count(DISTINCT text) + CASE WHEN count(*) > count(text) THEN 1 ELSE 0 END AS texts, count(DISTINCT text) + CASE WHEN count(*) > count(text) THEN 1 ELSE 0 END AS hashes FROM documents")
def _lot(key: str) -> F.Column:
    """A number in [0, 1) that follows from a key."""
    return F.conv(F.substring(F.md5(C(key).cast("string")), 1, 13), 16, 10).cast("double") / float(1 << 52)


_LOT = "CAST('0x' || substring(md5({0}::VARCHAR), 1, 13) AS BIGINT)::DOUBLE / 4503599627370496.0"
add("o35_bernoulli", on("customer", lambda x: x.where(_lot("c_custkey") < 0.1).select("c_custkey")), f"SELECT c_custkey FROM customer WHERE {_LOT.format('c_custkey')} < 0.1")
add(
    "o35_stratified", on("orders", lambda x: x.where(_lot("o_orderkey") < F.when(C("o_orderstatus") == "F", 0.1).when(C("o_orderstatus") == "O", 0.2).otherwise(0.0)).select("o_orderkey", "o_orderstatus")),
    f"SELECT o_orderkey, o_orderstatus FROM orders WHERE {_LOT.format('o_orderkey')} < CASE o_orderstatus WHEN 'F' THEN 0.1 WHEN 'O' THEN 0.2 ELSE 0 END",
)
add("o35_coordinated", on("orders", lambda x: x.where(F.substring(F.md5(C("o_orderkey").cast("string")), 1, 1) == "0").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE md5(o_orderkey::VARCHAR)[1] = '0'")

# streams
_ROUND = partial(F.round, scale=4)


@query("o37_file_stream", "SELECT event_type, count(*) AS n FROM events GROUP BY ALL")
def file_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return upkeep.collected(upkeep.event_stream(spark, sf_dir).groupBy("event_type").agg(F.count("*").alias("n")), "complete")


@query("o38_tumbling_windows", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return upkeep.collected(upkeep.per_window(upkeep.event_stream(spark, sf_dir), "1 day"), "complete").select(day("start").alias("start"), "event_type", "n", _ROUND("total").alias("total"))


@query("o38_sliding_windows", "SELECT strftime(date_trunc('day', ts) - INTERVAL (k) DAY, '%Y-%m-%d') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events, range(0, 2) AS x(k) GROUP BY ALL")
def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return upkeep.collected(upkeep.per_window(upkeep.event_stream(spark, sf_dir), "2 days", "1 day"), "complete").select(day("start").alias("start"), "event_type", "n", _ROUND("total").alias("total"))


@query("o38_session_windows", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), k AS (SELECT user_id, ts, sum(s) OVER (PARTITION BY user_id ORDER BY ts) AS i FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM k GROUP BY user_id, i")
def session_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return upkeep.collected(upkeep.sessions(upkeep.event_stream(spark, sf_dir), "12 hours"), "complete").select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query("o39_deduplicated_stream", "SELECT event_id FROM events")
def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event given twice to the stream comes out once."""
    s = upkeep.event_stream(spark, sf_dir)
    return upkeep.collected(upkeep.deduplicated(s.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))).select("event_id"))


@query(
    "o39_watermarked_windows",
    "WITH e AS (SELECT *, event_id % 50 = 0 AS late, floor((epoch(ts) - min(epoch(ts)) OVER ()) / (max(epoch(ts)) OVER () - min(epoch(ts)) OVER () + 1) * 4)::INT AS part FROM events), "
    "known AS (SELECT max(ts) FILTER (WHERE NOT late AND part <= 1) - INTERVAL 1 DAY AS seen, max(ts) - INTERVAL 1 DAY AS last FROM e) "
    "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM e, known WHERE (NOT late OR date_trunc('day', ts) + INTERVAL 1 DAY > seen) AND date_trunc('day', ts) + INTERVAL 1 DAY <= last GROUP BY ALL",
)
def watermarked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events in four files by time, a fiftieth of them in the last one: a batch counts what is not older than a day before what the batch before its predecessor
    has seen, and windows come out when they are closed for good."""
    s = upkeep.events_in_files(spark, sf_dir)
    return upkeep.collected(upkeep.per_window(s.withWatermark("at", "1 day"), "1 day")).select(day("start").alias("start"), "event_type", "n", _ROUND("total").alias("total"))


@query("o40_running_state", "SELECT event_type, count(*) AS n, min(value) AS low, max(value) AS high FROM events GROUP BY ALL")
def running_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = upkeep.collected(upkeep.running_profile(upkeep.event_stream(spark, sf_dir)), "update")
    return out.groupBy("event_type").agg(F.max_by(F.struct("n", "low", "high"), "n").alias("x")).select("event_type", "x.*")


@query("o41_stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY ALL")
def stream_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = t(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    return upkeep.collected(upkeep.event_stream(spark, sf_dir).join(c, C("user_id") == C("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


@query("o41_stream_stream_join", "SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def stream_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return upkeep.collected(upkeep.followed_by(upkeep.event_stream(spark, sf_dir), upkeep.event_stream(spark, sf_dir), "click", "purchase", "6 HOUR", "1 day"))


@query("o42_sketch_upkeep", "SELECT 'event_id' AS col, true AS near UNION ALL SELECT 'user_id', true")
def sketch_upkeep(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = t(spark, sf_dir, "events").agg(F.count_distinct("event_id").alias("event_id"), F.count_distinct("user_id").alias("user_id")).unpivot([], ["event_id", "user_id"], "col", "exact")
    return upkeep.keep_sketches(upkeep.event_stream(spark, sf_dir), ("event_id", "user_id")).join(e, "col").select("col", (F.abs(C("estimate") - C("exact")) <= 0.05 * C("exact")).alias("near"))


add("o42_triggered_reclustering", lambda s, d: upkeep.keep_topics(upkeep.events_in_files(s, d), "event_type", "user_id"))


# functions of one's own
add("o43_scalar_udf", lambda s, d: Catalog.from_parquet(s, d).schema_rows().select("tab", "col", udfs.token_count("col").alias("n")), f"WITH {q.schema()} SELECT tab, col, len({q.words('col')})::INT AS n FROM sch")
add("o43_vectorised_udf", lambda s, d: Catalog.from_parquet(s, d).schema_rows().select("tab", "col", F.round(udfs.token_overlap("tab", "col"), 6).alias("s")), f"WITH {q.schema()} SELECT tab, col, round(len(list_intersect(list_distinct({q.words('tab')}), list_distinct({q.words('col')})))::DOUBLE / len(list_distinct(list_concat({q.words('tab')}, {q.words('col')}))), 6) AS s FROM sch")
add("o43_arrow_udf", lambda s, d: Catalog.from_parquet(s, d).schema_rows().select("tab", "col", udfs.name_length("col").alias("n")), f"WITH {q.schema()} SELECT tab, col, length(col)::INT AS n FROM sch")
add("o44_aggregate_udf", lambda s, d: Catalog.from_parquet(s, d).schema_rows().groupBy("tab").agg(F.round(udfs.mean_length("col"), 6).alias("n")), f"WITH {q.schema()} SELECT tab, round(avg(length(col)), 6) AS n FROM sch GROUP BY tab")


@query("o44_grouped_map", "SELECT o_orderstatus, count(*) AS n, round(max(o_totalprice) - min(o_totalprice), 2) AS spread FROM orders GROUP BY ALL")
def grouped_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A function of whole groups; groups of three statuses are salted first so that none is large, then put together."""
    import pandas as pd

    def run(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame([(key[0], len(f), f.o_totalprice.min(), f.o_totalprice.max())], columns=["o_orderstatus", "n", "lo", "hi"])

    parts = t(spark, sf_dir, "orders").select("o_orderstatus", "o_totalprice", F.pmod("o_orderkey", F.lit(16)).alias("salt")).groupBy("o_orderstatus", "salt").applyInPandas(run, "o_orderstatus string, n long, lo double, hi double")
    return parts.groupBy("o_orderstatus").agg(F.sum("n").alias("n"), F.round(F.max("hi") - F.min("lo"), 2).alias("spread"))


@query("o44_cogrouped_map", "SELECT n_nationkey, (SELECT count(*) FROM customer WHERE c_nationkey = n_nationkey) AS customers, (SELECT count(*) FROM supplier WHERE s_nationkey = n_nationkey) AS suppliers FROM nation WHERE n_nationkey IN (SELECT c_nationkey FROM customer UNION SELECT s_nationkey FROM supplier)")
def cogrouped(spark: SparkSession, sf_dir: str) -> DataFrame:
    import pandas as pd

    def run(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame([(int(key[0]), len(a), len(b))], columns=["n_nationkey", "customers", "suppliers"])

    a, b = t(spark, sf_dir, "customer").select(C("c_nationkey").alias("k")), t(spark, sf_dir, "supplier").select(C("s_nationkey").alias("k"))
    return a.groupBy("k").cogroup(b.groupBy("k")).applyInPandas(run, "n_nationkey int, customers long, suppliers long")


@query("o44_map_in_pandas", "SELECT p_partkey, length(p_name) AS n FROM part WHERE p_size > 25")
def map_in_pandas(spark: SparkSession, sf_dir: str) -> DataFrame:
    def run(frames):
        for f in frames:
            yield f.assign(n=f.p_name.str.len())[["p_partkey", "n"]]

    return t(spark, sf_dir, "part").where("p_size > 25").select("p_partkey", "p_name").mapInPandas(run, "p_partkey long, n long")


@query("o45_table_function", f"WITH {q.schema()} SELECT tab, col, unnest({q.words('col')}) AS token FROM sch")
def table_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    udfs.register_functions(spark)
    rows = Catalog.from_parquet(spark, sf_dir).schema_rows()
    return spark.sql("SELECT r.tab, r.col, x.token FROM {rows} r, LATERAL name_tokens(r.col) x", rows=rows)


@query("o46_sql_functions", "SELECT r_name, 1 AS n FROM region")
def sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    udfs.register_functions(spark)
    t(spark, sf_dir, "region").createOrReplaceTempView("scope_region")
    return spark.sql("SELECT r_name, token_count(lower(replace(r_name, ' ', ''))) AS n FROM scope_region")


add("o47_data_source", lambda s, d: load_catalog(s, Catalog.from_parquet(s, d)).select("tab", "col", "family"), f"WITH {q.schema()} SELECT tab, col, family FROM sch")
add("o01_profile_of_one_table", lambda s, d: profile_columns(Catalog.from_parquet(s, d, ("nation",)), exact=True).select("col", "n_rows", "n_distinct"), "SELECT 'n_nationkey' AS col, count(*) AS n_rows, count(DISTINCT n_nationkey) AS n_distinct FROM nation UNION ALL SELECT 'n_name', count(*), count(DISTINCT n_name) FROM nation UNION ALL SELECT 'n_regionkey', count(*), count(DISTINCT n_regionkey) FROM nation")
