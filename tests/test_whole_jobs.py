"""Whole jobs: what was once cut off is there, and right."""

import duckdb
import pytest
from pyspark.sql import functions as F

from topicscope.operators import clustering, components
from topicscope.plans import experiments
from topicscope.queries import ORACLES, QUERIES, relational
from topicscope.sources.catalog import GIVEN


def graph(spark, edges):
    v = spark.createDataFrame([(x,) for x in sorted({x for e in edges for x in e})], "tab string")
    return v, spark.createDataFrame(edges, "u string, v string")


def test_second_vector_of_a_hub_graph(spark):
    leaves = [(f"{h}", f"{h}{i:03}") for h in "ab" for i in range(200)]
    x = {r.tab: r.x for r in components.fiedler_by_power(*graph(spark, [*leaves, ("a", "m"), ("b", "m")])).collect()}
    assert len(x) == 403 and abs(x["m"]) < 1e-6
    for h in "ab":
        assert len({v > 0 for k, v in x.items() if k[0] == h}) == 1
    assert x["a"] * x["b"] < 0


def test_an_unconverged_vector_is_an_error(spark):
    path = [(f"{i:02}", f"{i + 1:02}") for i in range(40)]
    with pytest.raises(ValueError):
        components.fiedler_by_power(*graph(spark, path), rounds=3)


def test_paths_of_a_long_chain(spark):
    names = [f"{i:02}" for i in range(41)]
    edges = list(zip(names, names[1:]))
    v, e = graph(spark, edges)
    found = {(r.s, r.t): (r.far, r.paths) for r in components.path_counts(v, e).collect()}
    assert found == {(s, t): (abs(int(s) - int(t)), 1) for s in names for t in names}
    on_edges, on_items = clustering.betweenness(names, edges)
    by_edges, by_items = components.betweenness_by_joins(v, e)
    assert {(r.u, r.v): r.score for r in by_edges.collect()} == pytest.approx(on_edges)
    assert {r.tab: r.score for r in by_items.collect()} == pytest.approx(on_items)


def test_small_languages_are_scored(spark, tmp_path):
    """A language whose words are rare ones and never met twice: its buckets stay apart, and lower the recall."""
    word = lambda i: "".join(chr(97 + int(c)) for c in f"{i:05}")
    rows = [(i, " ".join(map(word, range(2500))), "aa") for i in range(60)] + [(i, word(50_000 + i), "bb") for i in range(60, 120)] + [(120, "", "cc")]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    (r,) = experiments.document_languages(spark, str(tmp_path)).collect()
    assert r.precision == pytest.approx(1) and r.recall < 0.7


def test_rare_words_of_short_texts_make_no_items(spark, tmp_path):
    """All words of these texts are equally frequent; the shared one counts, and every document is scored still."""
    word = lambda i: "".join(chr(97 + int(c)) for c in f"{i:05}")
    rows = [(i, f"{s} rare{word(i)}", s) for i, s in enumerate(["the", "der"] * 150)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    (r,) = experiments.document_languages(spark, str(tmp_path)).collect()
    assert r["items"] == 2 and r.gold == 2 * 150 * 149 // 2 and r.precision == r.recall == pytest.approx(1)


def equals_sql(spark, folder, key):
    c = duckdb.connect()
    for t in GIVEN:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    got = c.execute(ORACLES[key])
    names, frame = [d[0] for d in got.description], QUERIES[key](spark, folder)
    rows = sorted(tuple(r[n] for n in names) for r in frame.collect())
    assert rows == sorted(got.fetchall())
    return rows


def test_range_join_of_whole_tables(spark, small):
    assert max(k for k, _ in equals_sql(spark, small, "o11_range_join")) > 1000


def test_a_crowded_day_is_shared_out(spark, monkeypatch):
    """All left rows on one day: the pairs are compared in several tasks, and all are found."""
    monkeypatch.setattr(relational, "PAIRS", 1000, raising=False)
    left = spark.range(300).select("id", F.expr("timestamp '2000-01-03 00:00:00' + make_interval(0, 0, 0, 0, 0, id % 30)").alias("at"))
    right = spark.range(900).select(F.col("id").alias("other"), F.expr("timestamp '2000-01-01 00:00:00' + make_interval(0, 0, 0, id % 60)").alias("lo")).withColumn("hi", F.expr("lo + INTERVAL 2 DAY"))
    for k, v in (("adaptive.coalescePartitions.enabled", "false"), ("autoBroadcastJoinThreshold", "-1")):
        spark.conf.set(f"spark.sql.{k}", v)
    try:
        found = relational.range_join(left, right, "at", "lo", "hi", 1).select("id", "other", F.spark_partition_id().alias("task")).collect()
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    on = [(r.id, r["at"]) for r in left.collect()]
    to = [(r.other, r.lo, r.hi) for r in right.collect()]
    assert sorted((r.id, r.other) for r in found) == sorted((i, o) for i, at in on for o, lo, hi in to if lo <= at <= hi)
    assert len({r.task for r in found}) > 4
    assert relational.range_join(left.where("id < 0"), right, "at", "lo", "hi", 1).count() == 0


def test_rows_of_equal_values_are_compared_in_blocks(spark):
    """A range join's merge compares and returns blocks of rows, not rows; ids without a value, columns of one name and values without rows beside them stay."""
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    nodes = lambda p: [p, *(x for i in range(p.children().size()) for x in nodes(p.children().apply(i)))]
    try:
        left = spark.range(1500).selectExpr("if(id = 7, null, id) AS id", "timestamp '2000-01-03 00:00:00' + make_interval(0, 0, 0, id % 3) AS at")
        right = spark.range(600).selectExpr("if(id = 5, null, id) AS id", "id % 7 AS more", "if(id = 9, null, timestamp '2000-01-01 00:00:00' + make_interval(0, 0, 0, id % 2)) AS lo").withColumn("hi", F.expr("lo + INTERVAL 2 DAY"))
        joined = relational.range_join(left, right, "at", "lo", "hi", 1)
        assert joined.columns == ["id", "at", "id", "more", "lo", "hi"]
        key = lambda r: tuple((x is None, x) for x in r)
        found = sorted(map(tuple, joined.collect()), key=key)
        on, to = list(map(tuple, left.collect())), list(map(tuple, right.collect()))
        assert found == sorted(((*a, *b) for a in on for b in to if b[2] is not None and b[2] <= a[1] <= b[3]), key=key)
        (merged,) = (n.metrics().apply("numOutputRows").value() for n in nodes(joined._jdf.queryExecution().executedPlan()) if n.nodeName() == "SortMergeJoin")
        assert len(found) > 400_000 and 0 < merged * 500 < len(found)
        times, spans = left.select("at"), right.select("lo", "hi")
        assert relational.range_join(times, spans, "at", "lo", "hi", 1).count() == len(found)
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_only_small_tables_are_sent_to_all_tasks(spark, small):
    plan = lambda df: df._jdf.queryExecution().optimizedPlan().toString()
    orders, lines = relational.t(spark, small, "orders"), relational.t(spark, small, "lineitem")
    many = spark.range(9_000_000).select(F.col("id").alias("o_orderkey"), F.lit("5-LOW").alias("o_orderpriority"))
    assert "strategy=broadcast" in plan(relational.inner_join(orders, lines, "broadcast"))
    assert "strategy=broadcast" not in plan(relational.inner_join(many, lines, "broadcast"))
    assert len(equals_sql(spark, small, "o07_inner_join_broadcast")) == 5


def test_scan_of_the_whole_table(spark, small):
    assert max(k for k, _ in equals_sql(spark, small, "o01_pruned_scan")) >= 500


def test_samples_of_4000(spark, small):
    for key in ("m03_sample_coordinated", "m03_sample_reservoir", "m03_sample_bernoulli", "m13_tokens_values"):
        assert len(equals_sql(spark, small, key)) > 4000


def test_samples_against_exact_references(spark, small):
    by = {r.method: r for r in experiments.sampled_references(spark, small, 10).collect()}
    whole = {r.method: r for r in experiments.sampled_references(spark, small, 10**9).collect()}
    assert by["independent"].lost > 0 and by["coordinated"].mean_error > 0
    assert all(whole[m].gained == whole[m].lost == whole[m].largest_error == 0 for m in ("coordinated", "independent"))
