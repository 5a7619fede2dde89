"""The experiments: every measure of every system on the stand-in catalogs."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.gold import gold_frame
from ..operators import ensemble, represent
from ..operators.clustering import MOST, agglomerate, betweenness, connected, divide, neighbours
from ..operators.profile import column_counts, sampled_sets
from ..operators.topics import compare_runs, match_all, match_by_topic, match_topics, matching_report, pair_scores, tokens_of_topics, topic_counts
from ..sources.catalog import Catalog, abbreviated, abbreviations, derived
from ..sources.shared import kept
from . import discover

GOLD = {"cat_core": "fine6", "cat_all": "fine6", "cat_split": "split_source", "cat_generic": "fine6", "cat_audit": "fine6"}


def systems(spark: SparkSession, folder: str, which: str, masked: bool = False) -> DataFrame:
    """clusterer, tab, cluster of the eight base clusterers, the three metas of one kind, flat, two-level, and boosted: at the top (by looked at or by chosen inputs) and everywhere."""
    model, base = discover.shared_base(spark, folder, which, masked)
    found = dict(base)
    for kind in ("vector", "value", "graph"):
        own = {c.name: base[c.name] for c in discover.EIGHT if c.kind == kind}
        found[f"meta_{kind}"] = ensemble.meta_cluster(own).labels
    found["flat"] = discover.discover(model, 1, False, base=base).labels
    found["two_level"] = discover.discover(model, 2, False, base=base).labels
    found["boosted"] = discover.discover(model, 2, True, base=base).labels
    found["boosted_by_choice"] = discover.discover(model, 2, True, base=base, k_limits="boosted").labels
    found["boosted_everywhere"] = discover.discover(model, 2, "everywhere", base=base).labels
    rows = [(k, t, c) for k, x in found.items() for t, c in sorted(x.items())]
    return spark.createDataFrame(rows, "clusterer string, tab string, cluster string")


def gold_of(spark: SparkSession, which: str, name: str | None = None) -> DataFrame:
    tables = sorted(derived_names(which))
    return gold_frame(spark, name or GOLD[which], tables)


def derived_names(which: str) -> list[str]:
    from ..sources.catalog import CUTS, GIVEN, STAR

    return [n for cuts in CUTS.values() for n in cuts] if which == "cat_split" else list(GIVEN if which == "cat_all" else STAR)


def accuracy(spark: SparkSession, folder: str, which: str, gold: str | None = None, masked: bool = False) -> DataFrame:
    """Precision, recall and F1 of all systems on a catalog, with their numbers of topics."""
    labels = systems(spark, folder, which, masked)
    return pair_scores(labels, gold_of(spark, which, gold)).join(topic_counts(labels), "clusterer").withColumn("catalog", F.lit(which))


def gains(spark: SparkSession, folder: str, which: str, one: str, other: str) -> DataFrame:
    scores = pair_scores(systems(spark, folder, which), gold_of(spark, which))
    return compare_runs(scores, one, other).withColumn("catalog", F.lit(which))


def linkage_tendency(spark: SparkSession, folder: str, which: str) -> DataFrame:
    """Precision and recall by linkage, and whether complete link is the more precise and single link the more complete."""
    s = pair_scores(systems(spark, folder, which), gold_of(spark, which)).where(F.col("clusterer").rlike("^(names|values)_"))
    parts = s.select(F.regexp_extract("clusterer", "^([a-z]+)_", 1).alias("representation"), F.regexp_extract("clusterer", "_([a-z]+)$", 1).alias("linkage"), "precision", "recall")
    p = parts.groupBy("representation").pivot("linkage", ["single", "complete"]).agg(F.first("precision").alias("p"), F.first("recall").alias("r"))
    return p.withColumn("as_reported", (F.col("complete_p") >= F.col("single_p")) & (F.col("single_r") >= F.col("complete_r")))


#: The references that the star tables are made with.
TRUE_REFERENCES = (
    ("nation", "n_regionkey", "region", "r_regionkey"), ("customer", "c_nationkey", "nation", "n_nationkey"), ("supplier", "s_nationkey", "nation", "n_nationkey"), ("orders", "o_custkey", "customer", "c_custkey"),
    ("lineitem", "l_orderkey", "orders", "o_orderkey"), ("lineitem", "l_partkey", "part", "p_partkey"), ("lineitem", "l_suppkey", "supplier", "s_suppkey"),
)


def false_references(spark: SparkSession, folder: str) -> DataFrame:
    """References found with given names, generic names, and generic names among similar tables only, against the true ones, and
    the precision and recall of both graph clusterers on each of these graphs."""
    truth = {(s, d) for s, _, d, _ in TRUE_REFERENCES}
    rows = []
    for name in ("cat_core", "cat_generic", "cat_generic_gated"):
        c = derived(spark, folder, name.removesuffix("_gated"))
        gate = represent.similarity_of_values(c) if name.endswith("_gated") else None
        found = [tuple(r) for r in represent.find_references(c, gate=gate, least_sim=0.1).collect()]  # catalog-sized
        linked = [(s, d) for s, _, d, _ in found]
        edges = sorted({(min(e), max(e)) for e in linked})
        for picker in ("betweenness", "spectral"):
            labels = divide(sorted(c.tables), edges, picker).labels
            score = pair_scores(represent.labels_frame(spark, labels, clusterer=picker), gold_frame(spark, "fine6", sorted(c.tables))).first()
            rows.append((name, picker, len(linked), sum(e not in truth for e in linked), len(truth - set(linked)), score["precision"], score["recall"]))
    return spark.createDataFrame(rows, "catalog string, clusterer string, found long, false long, missed long, precision double, recall double")


def sampled_references(spark: SparkSession, folder: str, k: int = 4000) -> DataFrame:
    """Value likeness and references from samples of ``k`` values a column (coordinated, or drawn for each column by itself) and from sketches, against
    all values: mean and largest error by pair of tables, and the references gained and lost. Keys come from all values."""
    c = Catalog.from_parquet(spark, folder)
    widths = represent.table_widths(c)
    exact = kept(represent.similarity_of_values(c).select("a", "b", F.col("sim").alias("exact")), "exact")
    references = {tuple(r) for r in represent.find_references(c).collect()}  # catalog-sized
    rows = []
    for name in ("coordinated", "independent", "sketched"):
        if name == "sketched":
            found, sampled = represent.similarity_of_values(c, sketched=True), None
        else:
            sets = sampled_sets(c, k, "coordinated" if name == "coordinated" else "reservoir")
            found = represent.value_similarity(represent.column_jaccard(c, sets=sets), widths)
            sampled = {tuple(r) for r in represent.find_references(c, candidates=represent.reference_candidates(c, sets=sets)).collect()}
        gap = F.abs(F.col("exact") - F.col("sim"))
        errors = exact.join(found, ["a", "b"], "full").fillna(0.0).agg(F.count("*"), F.avg(gap), F.max(gap)).first()
        text = lambda xs: ", ".join(sorted(f"{s}.{x} -> {d}.{y}" for s, x, d, y in xs))
        changed = (None,) * 4 if sampled is None else (len(sampled - references), len(references - sampled), text(sampled - references), text(references - sampled))
        rows.append((name, *errors, *changed))
    return spark.createDataFrame(rows, "method string, pairs long, mean_error double, largest_error double, gained long, lost long, gained_references string, lost_references string")


def discovered_matching(spark: SparkSession, folder: str) -> DataFrame:
    """Two schemas matched column by column: all with all, inside topics that experts matched, and inside topics that were discovered in each schema by
    itself and matched by their words. Comparisons of columns and of topics, and precision and recall."""
    left, right = Catalog.from_parquet(spark, folder), derived(spark, folder, "cat_abbrev")
    truth = abbreviated_truth(spark, left)
    gold = gold_frame(spark, "fine6").withColumnRenamed("topic", "cluster")
    other = spark.createDataFrame([(abbreviated(r["tab"]), r["cluster"]) for r in gold.collect()], "tab string, cluster string")
    labels = [represent.labels_frame(spark, x) for x in (discover.discover(*_based(discover.shared_base(spark, folder, "cat_all"))).labels, discover.discover(discover.Model(right)).labels)]
    out = [matching_report(match_all(left, right), truth).withColumn("method", F.lit("all_to_all")).withColumn("topics", F.lit(0).cast("long"))]
    for name, one, two in (("by_expert_topics", gold, other), ("by_discovered_topics", *labels)):
        matched = kept(match_topics(tokens_of_topics(left, one), tokens_of_topics(right, two)), "matched")
        n = one.select("cluster").distinct().count() * two.select("cluster").distinct().count()
        out.append(matching_report(match_by_topic(left, right, one, two, matched), truth).withColumn("method", F.lit(name)).withColumn("topics", F.lit(n).cast("long")))
    return out[0].unionByName(out[1]).unionByName(out[2])


def _based(found: tuple) -> tuple:
    """Arguments of ``discover`` for a model whose base clusterers have run."""
    model, base = found
    return model, 2, True, discover.EIGHT, base


def representative_costs(spark: SparkSession, folder: str, which: str = "cat_split") -> DataFrame:
    """Centrality over a catalog's whole graph, and inside its discovered topics: graphs, tables, links, counted steps and seconds.

    A step is a link looked at by the search from one table; the searches are those that the scores are made from.
    """
    model, base = discover.shared_base(spark, folder, which)
    labels = discover.discover(*_based((model, base))).labels
    edges = sorted({(min(e), max(e)) for e in model.pairs("references")})
    whole = [(sorted(labels), edges)]
    by_topic = [(sorted(t for t in labels if labels[t] == c), [e for e in edges if labels[e[0]] == labels[e[1]] == c]) for c in sorted(set(labels.values()))]
    rows = []
    for name, graphs in (("whole", whole), ("by_topic", by_topic)):
        steps = 0
        for items, links in graphs:
            near = neighbours(items, links)
            for part in connected(items, links):
                steps += len(part) * sum(len(near[x]) for x in part)
        began = time.perf_counter()
        for items, links in graphs:
            betweenness(items, links)
        rows.append((name, len(graphs), sum(len(i) for i, _ in graphs), sum(len(e) for _, e in graphs), steps, time.perf_counter() - began))
    return spark.createDataFrame(rows, "graph string, graphs int, tables int, links int, steps long, seconds double")


def scale_costs(spark: SparkSession, folder: str, copies: tuple[int, ...] = (1, 2, 4)) -> DataFrame:
    """Tables, columns and rows of repeated star tables, the references found inside a copy, and seconds to count the values, to find references and to
    compare all columns."""
    rows = []
    for k in copies:
        c = replicated(spark, folder, k)
        times = [time.perf_counter()]
        total = column_counts(c).groupBy("tab").agg(F.max("n_rows").alias("n")).agg(F.sum("n")).first()[0]
        times.append(time.perf_counter())
        found = represent.find_references(c).where(F.substring("src_table", -2, 2) == F.substring("dst_table", -2, 2)).count()
        times.append(time.perf_counter())
        represent.column_jaccard(c).count()
        times.append(time.perf_counter())
        rows.append((k, len(c), len(c.attributes()), total, found, *(b - a for a, b in zip(times, times[1:], strict=False))))
    return spark.createDataFrame(rows, "copies int, tables int, columns int, n_rows long, found long, seconds_values double, seconds_references double, seconds_overlaps double")


def abbreviated_truth(spark: SparkSession, catalog: Catalog) -> DataFrame:
    rows = [(t, c, abbreviated(t), x) for t, df in catalog.tables.items() for c, x in abbreviations(df.columns).items()]
    return spark.createDataFrame(rows, "t1 string, c1 string, t2 string, c2 string")


def document_languages(spark: SparkSession, folder: str) -> DataFrame:
    """The engine on documents: those that share their most frequent words are an item, items are clustered by all their words, and every document is
    scored by its item's cluster against its language.

    Nothing of an item comes from the language. Among equally frequent words of a document, that counts which is a most frequent word of the most documents, so
    rare words of short texts make no items of their own where others are shared. Documents without a word are one item; all tokens of all documents count.
    """
    docs = spark.read.parquet(f"{folder}/documents.parquet").where("lang is not null").select("doc_id", "lang", F.coalesce("text", F.lit("")).alias("text"))
    tokens = F.filter(F.split(F.lower("text"), "[^\\p{L}]+"), lambda x: x != "")
    words = docs.repartition("doc_id").select("doc_id", F.explode_outer(tokens).alias("token")).groupBy("doc_id", "token").agg(F.count("token").alias("n"))  # texts are sent once, not words
    top = words.withColumn("most", F.max("n").over(Window.partitionBy("doc_id"))).where("n = most").select("doc_id", F.coalesce("token", F.lit("")).alias("token"))
    top = kept(top, "top_words")
    first = F.max(F.struct("spread", "token"))["token"]
    item = kept(top.join(top.groupBy("token").agg(F.count("*").alias("spread")), "token").groupBy("doc_id").agg(first.alias("tab")), "items")
    tf = words.where("token is not null").join(item, "doc_id").groupBy("tab", "token").agg(F.sum("n").alias("tf"))
    return _clustered_items(item, tf, docs.select(F.col("doc_id").cast("string").alias("tab"), F.col("lang").alias("topic")), "documents")


def _clustered_items(item: DataFrame, tf: DataFrame, gold: DataFrame, name: str) -> DataFrame:
    """Scores of documents (doc_id, tab) by the clusters of their items; ``tf`` are the items' tokens. The driver gets numbers only: 20 bytes a pair of items."""
    spark = item.sparkSession
    items = sorted(r["tab"] for r in item.select("tab").distinct().collect())
    if len(items) > MOST:
        raise ValueError(f"{len(items)} items; at most {MOST} are clustered")
    places = spark.createDataFrame(list(enumerate(items)), "i int, tab string")
    weights = represent.weight_tokens(kept(tf.join(F.broadcast(places), "tab").select(F.col("i").alias("tab"), "token", "tf"), "tokens_of_items"))
    found = represent.vector_similarity(weights).toArrow()
    pairs = ((items[a], items[b], min(1.0, s)) for a, b, s in zip(*(found[c].to_numpy() for c in ("a", "b", "sim")), strict=True))
    labels = represent.labels_frame(spark, agglomerate(items, pairs, "average").labels)
    found = item.join(labels, "tab").select(F.lit(name).alias("clusterer"), F.col("doc_id").cast("string").alias("tab"), "cluster")
    return pair_scores(found, gold).join(topic_counts(labels.withColumn("clusterer", F.lit(name))), "clusterer").withColumn("items", F.lit(len(items)).cast("long"))


def embedding_labels(spark: SparkSession, folder: str, planes: int = 9) -> DataFrame:
    """The same for vectors: those on the same side of ``planes`` fixed random planes through the mean are an item (2**planes at most), items are clustered by
    the cosine of their mean vectors, and every vector is scored by its item's cluster against its label."""
    e = spark.read.parquet(f"{folder}/embeddings.parquet").where("embedding is not null and label is not null").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("e"))
    long = e.select("vec_id", F.posexplode("e").alias("i", "x"))
    middle = [r["m"] for r in long.groupBy("i").agg(F.avg("x").alias("m")).orderBy("i").collect()]  # one number a dimension
    rng = np.random.default_rng(5)
    sides = []
    for _ in range(planes):
        plane = rng.standard_normal(len(middle))
        at = F.aggregate(F.zip_with("e", F.array(*[F.lit(float(x)) for x in plane]), lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
        sides.append(F.when(at >= float(plane @ np.array(middle)), "1").otherwise("0"))
    item = kept(e.select(F.col("vec_id").alias("doc_id"), F.concat(*sides).alias("tab"), F.transform("e", lambda x, i: x - F.get(F.array(*map(F.lit, middle)), i)).alias("e")), "items")
    means = item.select("tab", F.posexplode("e").alias("i", "x")).groupBy("tab", "i").agg(F.avg("x").alias("x"))
    rows: dict[str, list] = {}
    for r in means.orderBy("tab", "i").collect():  # 2**planes vectors at most
        rows.setdefault(r["tab"], []).append(r["x"])
    names = sorted(rows)
    m = np.array([rows[n] for n in names])
    m /= np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-12)
    sim = np.clip(m @ m.T, 0, 1)
    pairs = [(names[i], names[j], float(sim[i, j])) for i in range(len(names)) for j in range(i) if sim[i, j] > 0]
    labels = represent.labels_frame(spark, agglomerate(names, pairs, "average").labels)
    found = item.join(labels, "tab").select(F.lit("embeddings").alias("clusterer"), F.col("doc_id").cast("string").alias("tab"), "cluster")
    gold = e.select(F.col("vec_id").cast("string").alias("tab"), F.col("label").cast("string").alias("topic"))
    return pair_scores(found, gold).join(topic_counts(labels.withColumn("clusterer", F.lit("embeddings"))), "clusterer").withColumn("items", F.lit(len(names)).cast("long"))


def replicated(spark: SparkSession, folder: str, times: int) -> Catalog:
    """``cat_core`` repeated under numbered names, values of each copy shifted apart, for scale series."""
    core = derived(spark, folder, "cat_core")
    tables = {}
    for k in range(times):
        for n, df in core.tables.items():
            moved = {f.name: (F.concat(F.col(f.name), F.lit(f"~{k}")) if f.dataType.simpleString() == "string" else F.col(f.name) + F.lit(k * 1_000_000_007).cast("long") if f.dataType.simpleString() in ("int", "bigint") else F.col(f.name)) for f in df.schema.fields}
            tables[f"{n}_{chr(97 + k)}"] = df.withColumns(moved) if k else df
    return Catalog(spark, tables)
