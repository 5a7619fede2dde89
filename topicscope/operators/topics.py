"""What topics are for: representatives and names, accuracy against experts, soft and finer topics, matching of two schemas."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.naming import name_sim, with_stripped
from ..sources.catalog import Catalog
from .clustering import Labels, agglomerate
from .clustering import betweenness as local_betweenness
from .ensemble import choose2, votes
from .profile import profile_columns
from .represent import schema_tokens, vector_similarity, weight_tokens

# ---------------------------------------------------------------- representatives


def induced(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """cluster, u, v: edges inside a cluster."""
    x, y = (labels.select(F.col("tab").alias(k), F.col("cluster").alias(f"c{k}")) for k in "uv")
    return edges.join(x, "u").join(y, "v").where("cu = cv").select(F.col("cu").alias("cluster"), "u", "v")


def centrality_by_cluster(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """cluster, tab, score, degree in the cluster's own graph: one task per cluster."""
    inside = induced(edges, labels)

    def scored(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        pairs = list(zip(frame.u, frame.v, strict=True))
        items = sorted({x for e in pairs for x in e})
        _, score = local_betweenness(items, pairs)
        return pd.DataFrame([(key[0], x, score[x], sum(x in e for e in pairs)) for x in items], columns=["cluster", "tab", "score", "degree"])

    found = inside.groupBy("cluster").applyInPandas(scored, "cluster string, tab string, score double, degree long")
    return labels.select("cluster", "tab").join(found, ["cluster", "tab"], "left").select("cluster", "tab", F.coalesce("score", F.lit(0.0)).alias("score"), F.coalesce("degree", F.lit(0)).alias("degree"))


def representatives(labels: DataFrame, edges: DataFrame, r: int = 1, overall: DataFrame | None = None) -> DataFrame:
    """cluster, tab, score, place: at most ``r`` tables per cluster by centrality, then degree, then centrality in the whole graph, then name."""
    scored = centrality_by_cluster(edges, labels)
    whole = overall.select("tab", F.col("score").alias("whole")) if overall is not None else labels.select("tab", F.lit(0.0).alias("whole"))
    order = Window.partitionBy("cluster").orderBy(F.desc(F.round("score", 9)), F.desc("degree"), F.desc(F.round("whole", 9)), "tab")
    return scored.join(whole, "tab", "left").withColumn("place", F.row_number().over(order)).where(F.col("place") <= r).select("cluster", "tab", "score", "place")


def label_topics(labels: DataFrame, edges: DataFrame, overall: DataFrame | None = None) -> DataFrame:
    """tab, topic: each topic called by its first representative."""
    first = representatives(labels, edges, 1, overall).select("cluster", F.col("tab").alias("topic"))
    return labels.select("tab", "cluster").join(F.broadcast(first), "cluster").select("tab", "topic")


def summary_importance(catalog: Catalog, edges: DataFrame, weights: tuple[float, float, float] = (1.0, 1.0, 1.0), profile: DataFrame | None = None) -> DataFrame:
    """tab, columns, values, links, importance: a baseline by links, columns and different values, each over its largest."""
    p = profile if profile is not None else profile_columns(catalog, exact=True)
    size = p.groupBy("tab").agg(F.count("*").alias("columns"), F.coalesce(F.sum("n_distinct"), F.lit(0)).alias("values"))
    ends = edges.select(F.col("u").alias("tab")).union(edges.select("v")).groupBy("tab").agg(F.count("*").alias("links"))
    joined = size.join(ends, "tab", "left").fillna(0, ["links"])
    over = lambda c: F.col(c) / F.greatest(F.max(c).over(Window.partitionBy()), F.lit(1))
    return joined.withColumn("importance", weights[0] * over("links") + weights[1] * over("columns") + weights[2] * over("values"))


def reference_tables(edges: DataFrame, labels: DataFrame, least_topics: int = 2) -> DataFrame:
    """tab, topics: tables whose neighbours lie in several topics."""
    both = edges.select(F.col("u").alias("tab"), F.col("v").alias("other")).union(edges.select("v", "u"))
    return both.join(labels.select(F.col("tab").alias("other"), "cluster"), "other").groupBy("tab").agg(F.count_distinct("cluster").alias("topics")).where(F.col("topics") >= least_topics)


# ---------------------------------------------------------------- accuracy


def _measures(df: DataFrame) -> DataFrame:
    p = F.when(F.col("found") > 0, F.col("both") / F.col("found")).otherwise(F.when(F.col("gold") == 0, 1.0).otherwise(0.0))
    r = F.when(F.col("gold") > 0, F.col("both") / F.col("gold")).otherwise(1.0)
    return df.withColumn("precision", p).withColumn("recall", r).withColumn("f1", F.when(F.col("precision") + F.col("recall") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0))


def pair_scores(labels: DataFrame, gold: DataFrame) -> DataFrame:
    """both, found, gold, precision, recall, f1 of pairs of tables, for each clusterer against ``gold`` (tab, topic), from counts."""
    joined = labels.join(F.broadcast(gold), "tab")
    count = lambda *by: joined.groupBy("clusterer", *by).agg(F.count("*").alias("n")).groupBy("clusterer").agg(F.sum(choose2(F.col("n"))).alias("x"))
    out = count("cluster", "topic").withColumnRenamed("x", "both").join(count("cluster").withColumnRenamed("x", "found"), "clusterer").join(count("topic").withColumnRenamed("x", "gold"), "clusterer")
    return _measures(out)


def expert_scores(labels: DataFrame, experts: DataFrame, mode: str = "any") -> DataFrame:
    """The same against several experts (expert, tab, topic): a pair is right if ``any`` or a ``majority`` of them put it together."""
    x, y = (experts.select("expert", "topic", F.col("tab").alias(k)) for k in "ab")
    n = experts.agg(F.count_distinct("expert").alias("k"))
    agreed = x.join(y, ["expert", "topic"]).where("a < b").groupBy("a", "b").agg(F.count_distinct("expert").alias("c")).crossJoin(F.broadcast(n))
    right = agreed.where(F.lit(mode == "any") | (F.col("c") * 2 > F.col("k"))).select("a", "b")
    p, q = (labels.select("clusterer", "cluster", F.col("tab").alias(k)) for k in "ab")
    made = p.join(q, ["clusterer", "cluster"]).where("a < b").select("clusterer", "a", "b")
    total = right.agg(F.count("*").alias("gold"))
    hits = made.join(right.withColumn("ok", F.lit(1)), ["a", "b"], "left").groupBy("clusterer").agg(F.count("*").alias("found"), F.coalesce(F.sum("ok"), F.lit(0)).alias("both"))
    return _measures(labels.select("clusterer").distinct().join(hits, "clusterer", "left").fillna(0, ["found", "both"]).crossJoin(F.broadcast(total)).select("clusterer", "both", "found", "gold"))


def topic_counts(labels: DataFrame) -> DataFrame:
    """clusterer, topics, topics_of_two: all topics, and those of two tables or more."""
    return labels.groupBy("clusterer", "cluster").agg(F.count("*").alias("n")).groupBy("clusterer").agg(F.count("*").alias("topics"), F.count_if(F.col("n") >= 2).alias("topics_of_two"))


def partition_scores(labels: DataFrame, gold: DataFrame) -> DataFrame:
    """clusterer, rand (adjusted for chance), nmi (arithmetic mean in the denominator), from contingency counts."""
    joined = labels.join(F.broadcast(gold), "tab")
    all_ = joined.groupBy("clusterer").agg(F.count("*").alias("n"))
    cells = joined.groupBy("clusterer", "cluster", "topic").agg(F.count("*").alias("c"))

    def side(by: str, name: str) -> DataFrame:
        k = joined.groupBy("clusterer", by).agg(F.count("*").alias("c")).join(all_, "clusterer")
        return k.groupBy("clusterer").agg(F.sum(choose2(F.col("c"))).alias(f"s_{name}"), F.sum(-F.col("c") / F.col("n") * F.ln(F.col("c") / F.col("n"))).alias(f"h_{name}"))

    one = joined.groupBy("clusterer", "cluster").agg(F.count("*").alias("nc"))
    two = joined.groupBy("clusterer", "topic").agg(F.count("*").alias("nt"))
    mutual = cells.join(one, ["clusterer", "cluster"]).join(two, ["clusterer", "topic"]).join(all_, "clusterer")
    info = mutual.groupBy("clusterer").agg(F.sum(choose2(F.col("c"))).alias("s"), F.sum(F.col("c") / F.col("n") * F.ln(F.col("c") * F.col("n") / (F.col("nc") * F.col("nt")))).alias("mi"), F.max(choose2(F.col("n"))).alias("pairs"))
    x = info.join(side("cluster", "c"), "clusterer").join(side("topic", "t"), "clusterer")
    expected = F.when(F.col("pairs") > 0, F.col("s_c") * F.col("s_t") / F.col("pairs")).otherwise(0.0)
    most = (F.col("s_c") + F.col("s_t")) / 2
    rand = F.when(most - expected != 0, (F.col("s") - expected) / (most - expected)).otherwise(1.0)
    return x.select("clusterer", rand.alias("rand"), F.when(F.col("h_c") + F.col("h_t") > 0, 2 * F.col("mi") / (F.col("h_c") + F.col("h_t"))).otherwise(1.0).alias("nmi"))


def compare_runs(scores: DataFrame, one: str, other: str) -> DataFrame:
    """measure, points: what ``one`` gains over ``other`` in percentage points."""
    long = scores.where(F.col("clusterer").isin(one, other)).unpivot("clusterer", ["precision", "recall", "f1"], "measure", "value")
    return long.groupBy("measure").agg((100 * (F.max(F.when(F.col("clusterer") == one, F.col("value"))) - F.max(F.when(F.col("clusterer") == other, F.col("value"))))).alias("points"))


# ---------------------------------------------------------------- soft and finer topics


def soften(result: DataFrame, inputs: DataFrame) -> DataFrame:
    """tab, cluster, degree: the mean vote of the inputs between a table and the other tables of a topic; 1 for a topic of itself alone."""
    v = votes(inputs)
    both = v.select(F.col("a").alias("tab"), F.col("b").alias("other"), "vote").union(v.select("b", "a", "vote"))
    sizes = result.groupBy("cluster").agg(F.count("*").alias("n"))
    cells = result.select("tab").join(sizes, how="cross")  # tables x topics
    sums = both.join(result.select(F.col("tab").alias("other"), "cluster"), "other").groupBy("tab", "cluster").agg(F.sum("vote").alias("s"))
    own = result.select("tab", "cluster", F.lit(1).alias("own"))
    joined = cells.join(sums, ["tab", "cluster"], "left").join(own, ["tab", "cluster"], "left").fillna(0, ["s", "own"])
    others = F.col("n") - F.col("own")
    return joined.select("tab", "cluster", F.when(others > 0, F.col("s") / others).otherwise(F.col("own").cast("double")).alias("degree")).where("degree > 0")


def soft_scores(assigned: DataFrame, gold: DataFrame, k: int = 1) -> DataFrame:
    """hits, n, share: tables whose gold topic is the majority topic of one of their ``k`` best clusters."""
    best = assigned.withColumn("place", F.row_number().over(Window.partitionBy("tab").orderBy(F.desc(F.round("degree", 9)), "cluster"))).where(F.col("place") <= k)
    first = assigned.withColumn("place", F.row_number().over(Window.partitionBy("tab").orderBy(F.desc(F.round("degree", 9)), "cluster"))).where("place = 1")
    named = first.join(gold, "tab").groupBy("cluster", "topic").agg(F.count("*").alias("n")).groupBy("cluster").agg(F.min_by("topic", F.struct(-F.col("n"), "topic")).alias("named"))
    hit = best.join(named, "cluster").join(gold, "tab").where("named = topic").select("tab").distinct()
    return gold.join(hit.withColumn("ok", F.lit(1)), "tab", "left").agg(F.coalesce(F.sum("ok"), F.lit(0)).alias("hits"), F.count("*").alias("n")).withColumn("share", F.col("hits") / F.col("n"))


def refine_topics(spark: SparkSession, labels: Labels, pairs: list[tuple[str, str, float]], depth: int = 2, linkage: str = "average") -> DataFrame:
    """tab, level, cluster: each topic clustered again by the similarities inside it, ``depth`` levels in all."""
    rows, now = [(t, 1, c) for t, c in labels.items()], dict(labels)
    for level in range(2, depth + 1):
        nxt: Labels = {}
        for c in sorted(set(now.values())):
            items = sorted(t for t in now if now[t] == c)
            inside = [p for p in pairs if p[0] in items and p[1] in items]
            nxt |= agglomerate(items, inside, linkage).labels
        rows += [(t, level, c) for t, c in nxt.items()]
        now = nxt
    return spark.createDataFrame(rows, "tab string, level int, cluster string")


# ---------------------------------------------------------------- matching two schemas


def match_all(left: Catalog, right: Catalog) -> DataFrame:
    """Every column of one schema against every column of the other: the baseline, catalog-sized."""
    x, y = _columns(left, "1"), _columns(right, "2")
    return x.crossJoin(y).select("t1", "c1", "t2", "c2", name_sim(F.col("p1"), F.col("p2"), "trigram").alias("score"))


def _columns(catalog: Catalog, side: str) -> DataFrame:
    return with_stripped(catalog.schema_rows()).select(F.col("tab").alias(f"t{side}"), F.col("col").alias(f"c{side}"), F.col("plain").alias(f"p{side}"))


def topic_documents(tokens: DataFrame, labels: DataFrame) -> DataFrame:
    """tab (the topic), token, tf: the words of all tables of a topic."""
    return tokens.join(F.broadcast(labels.select("tab", "cluster")), "tab").groupBy(F.col("cluster").alias("tab"), "token").agg(F.sum("tf").alias("tf"))


def match_topics(left: DataFrame, right: DataFrame, scheme: str = "log_tf") -> DataFrame:
    """x, y, sim: each left topic with its likest right topic, by cosine of their documents."""
    both = left.select(F.concat(F.lit("1 "), "tab").alias("tab"), "token", "tf").union(right.select(F.concat(F.lit("2 "), "tab"), "token", "tf"))
    sims = vector_similarity(weight_tokens(both, scheme)).where(F.col("a").startswith("1 ") & F.col("b").startswith("2 "))
    order = Window.partitionBy("a").orderBy(F.desc(F.round("sim", 9)), "b")
    return sims.withColumn("place", F.row_number().over(order)).where("place = 1").select(F.substring("a", 3, 500).alias("x"), F.substring("b", 3, 500).alias("y"), "sim")


def match_by_topic(left: Catalog, right: Catalog, topics1: DataFrame, topics2: DataFrame, matched: DataFrame) -> DataFrame:
    """Columns compared inside matched topics only: an equi-join on the topics instead of all pairs."""
    x = _columns(left, "1").join(F.broadcast(topics1.select(F.col("tab").alias("t1"), F.col("cluster").alias("x"))), "t1")
    y = _columns(right, "2").join(F.broadcast(topics2.select(F.col("tab").alias("t2"), F.col("cluster").alias("y"))), "t2")
    return x.join(F.broadcast(matched.select("x", "y")), "x").join(y, "y").select("t1", "c1", "t2", "c2", name_sim(F.col("p1"), F.col("p2"), "trigram").alias("score"))


def best_matches(compared: DataFrame, least: float = 0.0) -> DataFrame:
    """Each left column with its best right one."""
    order = Window.partitionBy("t1", "c1").orderBy(F.desc(F.round("score", 9)), "t2", "c2")
    return compared.where(F.col("score") > least).withColumn("place", F.row_number().over(order)).where("place = 1").drop("place")


def matching_report(compared: DataFrame, truth: DataFrame, least: float = 0.0) -> DataFrame:
    """comparisons, proposed, right, precision, recall of the best matches against a known mapping (t1, c1, t2, c2)."""
    found = best_matches(compared, least)
    n = compared.agg(F.count("*").alias("comparisons"))
    hit = found.join(truth, ["t1", "c1", "t2", "c2"], "left_semi").agg(F.count("*").alias("right"))
    out = n.crossJoin(found.agg(F.count("*").alias("proposed"))).crossJoin(hit).crossJoin(truth.agg(F.count("*").alias("known")))  # one row each
    return out.select("comparisons", "proposed", "right", F.when(F.col("proposed") > 0, F.col("right") / F.col("proposed")).otherwise(0.0).alias("precision"), (F.col("right") / F.col("known")).alias("recall"))


def comparisons(tables1: int, tables2: int, columns: int, topics1: int, topics2: int) -> tuple[int, int]:
    """All-to-all comparisons of columns, and of topics."""
    return tables1 * columns * tables2 * columns, topics1 * topics2


def tokens_of_topics(catalog: Catalog, labels: DataFrame) -> DataFrame:
    return topic_documents(schema_tokens(catalog), labels)
