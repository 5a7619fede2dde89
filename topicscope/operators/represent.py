"""The three ways a catalog is described: token vectors, a graph of references, a matrix of value overlap."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.naming import name_sim, with_stripped, words
from ..sources.catalog import Catalog
from .profile import column_counts, column_overlaps, column_sizes, find_keys, sampled_sets, value_sets

# ---------------------------------------------------------------- token vectors


def schema_tokens(catalog: Catalog, parts: tuple[str, ...] = ("table", "column"), value_limit: int = 4000) -> DataFrame:
    """tab, token, tf: the words of a table's name (``table``), of its columns' names (``column``), of its text values (``value``)."""
    schema = catalog.schema_rows()
    frames = []
    if "table" in parts:
        frames.append(schema.select("tab").distinct().select("tab", F.explode(words(F.col("tab"))).alias("token")))
    if "column" in parts:
        frames.append(with_stripped(schema).select("tab", F.explode(words(F.col("plain"))).alias("token")))
    if "value" in parts:
        from .profile import sample_values

        texts = {(a.table, a.name) for a in catalog.attributes() if a.family == "textual"}
        names = catalog.spark.createDataFrame(sorted(texts), "tab string, col string")
        sampled = sample_values(catalog, value_limit).join(F.broadcast(names), ["tab", "col"], "left_semi")
        frames.append(sampled.select("tab", F.explode(F.filter(F.split(F.lower("v"), "[^\\p{L}\\p{N}]+"), lambda x: x != "")).alias("token")))
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out.groupBy("tab", "token").agg(F.count("*").alias("tf"))


SCHEMES = ("tf", "log_tf", "binary", "tfidf", "tfidf_smooth", "tfidf_prob")


def weight_tokens(tf: DataFrame, scheme: str = "tfidf_smooth") -> DataFrame:
    """tab, token, weight under a scheme; the inverse frequency is ln(N/df), ln(1 + N/df), or ln((N - df)/df) from 0 up."""
    n = tf.agg(F.count_distinct("tab").alias("n"))
    df = tf.groupBy("token").agg(F.count_distinct("tab").alias("df"))
    joined = tf.join(df, "token").crossJoin(F.broadcast(n))  # one row
    ratio = F.col("n") / F.col("df")
    weight: dict[str, Column] = {
        "tf": F.col("tf").cast("double"), "log_tf": 1 + F.ln("tf"), "binary": F.lit(1.0), "tfidf": F.col("tf") * F.ln(ratio), "tfidf_smooth": F.col("tf") * F.ln(1 + ratio),
        "tfidf_prob": F.col("tf") * F.when(F.col("n") > 2 * F.col("df"), F.ln((F.col("n") - F.col("df")) / F.col("df"))).otherwise(0.0),
    }
    return joined.select("tab", "token", weight[scheme].alias("weight")).where("weight > 0")


VECTOR_METHODS = ("cosine", "jaccard", "dice", "overlap", "euclidean")


def vector_similarity(weights: DataFrame, method: str = "cosine") -> DataFrame:
    """a, b, sim for pairs of items with a common token (a < b); weights must be positive.

    One self-join on the token and one sum per pair; the measures differ in what they make of the sums. ``euclidean`` is
    1 / (1 + distance) and covers the pairs with a common token only.
    """
    if method not in VECTOR_METHODS:
        raise ValueError(f"unknown method {method}")
    norms = weights.groupBy("tab").agg(F.sum(F.col("weight") * F.col("weight")).alias("sq"), F.count("*").alias("k"))
    x, y = (weights.select(F.col("tab").alias(s), "token", F.col("weight").alias(f"w{s}")) for s in "ab")
    sums = x.join(y, "token").where("a < b").groupBy("a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("dot"), F.count("*").alias("both"))
    for s in "ab":
        sums = sums.join(norms.select(F.col("tab").alias(s), F.col("sq").alias(f"sq{s}"), F.col("k").alias(f"k{s}")), s)
    made = {
        "cosine": F.col("dot") / F.sqrt(F.col("sqa") * F.col("sqb")), "jaccard": F.col("both") / (F.col("ka") + F.col("kb") - F.col("both")), "dice": 2 * F.col("both") / (F.col("ka") + F.col("kb")),
        "overlap": F.col("both") / F.least("ka", "kb"), "euclidean": 1 / (1 + F.sqrt(F.greatest(F.lit(0.0), F.col("sqa") + F.col("sqb") - 2 * F.col("dot")))),
    }
    return sums.select("a", "b", made[method].alias("sim"))


# ---------------------------------------------------------------- references


def reference_candidates(catalog: Catalog, profile: DataFrame | None = None, name_method: str = "edit", sample: int | None = None, sets: DataFrame | None = None) -> DataFrame:
    """Each column against each key of the same class in another table: sizes, cover, name likeness, inclusion.

    ``profile`` must hold exact distinct counts. ``sample``: inclusion, sizes and cover are taken from so many values of each column at most, those of
    smallest hash; keys come from all values. ``sets``: other value sets to compare. Values are grouped once for
    all pairs; nothing is joined pair by pair, and no table is scanned but for the catalog's written value counts or samples.
    """
    profile = profile if profile is not None else column_counts(catalog)
    spark, attributes = catalog.spark, catalog.attributes()
    ids = spark.createDataFrame([(a.id, a.table, a.name) for a in attributes], "cid int, tab string, col string")
    sets = sets if sets is not None else sampled_sets(catalog, sample) if sample else value_sets(catalog)
    sizes, shared = column_sizes(sets), column_overlaps(sets)
    plain = with_stripped(catalog.schema_rows()).select("tab", "col", "plain")
    named = profile.select("tab", "col", "family").join(ids, ["tab", "col"]).join(plain, ["tab", "col"]).join(sizes, "cid", "left")
    keys = find_keys(profile).select(F.col("tab").alias("dst_table"), F.col("col").alias("dst_col"))
    a = named.select(F.col("tab").alias("dst_table"), F.col("col").alias("dst_col"), F.col("cid").alias("dst"), F.col("family").alias("kind"), F.col("size").alias("dst_size"), F.col("plain").alias("dst_name")).join(keys, ["dst_table", "dst_col"], "left_semi")
    b = named.where("family <> 'unsupported'").select(F.col("tab").alias("src_table"), F.col("col").alias("src_col"), F.col("cid").alias("src"), F.col("family"), F.coalesce("size", F.lit(0)).alias("src_size"), F.col("plain").alias("src_name"))
    pairs = a.join(b, (a.kind == b.family) & (a.dst_table != b.src_table))  # columns x keys of one class: catalog-sized
    both = pairs.withColumn("c1", F.least("src", "dst")).withColumn("c2", F.greatest("src", "dst")).join(shared, ["c1", "c2"], "left").withColumn("shared", F.coalesce("shared", F.lit(0)))
    return both.select(
        "src_table", "src_col", "dst_table", "dst_col", "src_size", "dst_size", "shared", (F.col("src_size") / F.col("dst_size")).alias("cover"),
        name_sim(F.col("src_name"), F.col("dst_name"), name_method).alias("name"), (F.col("shared") == F.col("src_size")).alias("included"),
    )


def find_references(catalog: Catalog, profile: DataFrame | None = None, least_card: int = 2, least_cover: float = 0.8, least_name: float = 0.5, gate: DataFrame | None = None, least_sim: float = 0.0, candidates: DataFrame | None = None, sample: int | None = None) -> DataFrame:
    """src_table, src_col, dst_table, dst_col: what meets all four conditions; ``gate`` (a, b, sim) admits pairs of similar tables only."""
    found = candidates if candidates is not None else reference_candidates(catalog, profile, sample=sample)
    if gate is not None:
        near = gate.where(F.col("sim") > least_sim)
        both = near.select(F.col("a").alias("src_table"), F.col("b").alias("dst_table")).union(near.select("b", "a"))
        found = found.join(F.broadcast(both), ["src_table", "dst_table"], "left_semi")
    return found.where(F.col("included") & (F.col("src_size") > least_card) & (F.col("cover") > least_cover) & (F.col("name") > least_name)).select("src_table", "src_col", "dst_table", "dst_col")


def explain_references(candidates: DataFrame, least_card: int = 2, least_cover: float = 0.8, least_name: float = 0.5) -> DataFrame:
    """Each candidate with the first condition, from 1 to 4, that rejects it (0: none)."""
    reason = F.when(~F.col("included"), 1).when(F.col("src_size") <= least_card, 2).when(F.col("cover") <= least_cover, 3).when(F.col("name") <= least_name, 4).otherwise(0)
    return candidates.withColumn("reason", reason)


def verify_inclusion(src: DataFrame, dst: DataFrame) -> bool:
    """Whether all values of the one-column ``src`` are among those of ``dst``; stops at the first that is not."""
    a, b = src.toDF("v").where("v is not null"), dst.toDF("v").where("v is not null")
    return a.join(b, "v", "left_anti").isEmpty()


def sketch_non_subsets(sketches: DataFrame, pairs: DataFrame) -> DataFrame:
    """``pairs`` (src, dst: column ids) whose sketched difference is empty: subsets pass always, others rarely."""
    s = sketches.select(F.col("cid").alias("src"), F.col("sketch").alias("s"))
    d = sketches.select(F.col("cid").alias("dst"), F.col("sketch").alias("d"))
    return pairs.join(s, "src").join(d, "dst").withColumn("outside", F.theta_sketch_estimate(F.theta_difference("s", "d"))).drop("s", "d").where("outside = 0")


def linkage_graph(references: DataFrame) -> DataFrame:
    """u, v (u < v): references without direction, parallel ones once, self references none."""
    ends = references.where("src_table <> dst_table").select(F.least("src_table", "dst_table").alias("u"), F.greatest("src_table", "dst_table").alias("v"))
    return ends.distinct()


# ---------------------------------------------------------------- value overlap


def column_jaccard(catalog: Catalog, masked: DataFrame | None = None, sample: int | None = None, sets: DataFrame | None = None) -> DataFrame:
    """t1, c1, t2, c2, jaccard for columns of different tables with a common value (t1 < t2); of ``sample`` values of each at most, if given."""
    names = None
    if masked is not None:
        hidden = {(r["tab"], r["col"]) for r in masked.select("tab", "col").collect()}  # columns of the catalog
        names = {(a.table, a.name) for a in catalog.attributes()} - hidden
    sets = sets if sets is not None else sampled_sets(catalog, sample) if sample else value_sets(catalog, names)
    if names is not None:
        sets = sets.where(F.col("cid").isin([a.id for a in catalog.attributes() if (a.table, a.name) in names]))
    ids = F.broadcast(catalog.spark.createDataFrame([(a.id, a.table, a.name) for a in catalog.attributes()], "cid int, tab string, col string"))
    sized = column_sizes(sets).join(ids, "cid")
    x, y = (sized.select(F.col("cid").alias(f"c{i}"), F.col("tab").alias(f"t{i}"), F.col("col").alias(f"n{i}"), F.col("size").alias(f"s{i}")) for i in (1, 2))
    pairs = column_overlaps(sets).join(x, "c1").join(y, "c2").where("t1 <> t2").withColumn("j", F.col("shared") / (F.col("s1") + F.col("s2") - F.col("shared")))
    swap = F.col("t1") > F.col("t2")
    pick = lambda a, b: F.when(swap, F.col(b)).otherwise(F.col(a))
    return pairs.select(pick("t1", "t2").alias("t1"), pick("n1", "n2").alias("c1"), pick("t2", "t1").alias("t2"), pick("n2", "n1").alias("c2"), F.col("j").alias("jaccard"))


def sketch_jaccard(catalog: Catalog, lg_k: int = 12) -> DataFrame:
    """The same from sketches: each table is scanned once and only sketches are compared."""
    from .profile import sketch_columns

    s = sketch_columns(catalog, lg_k)
    x, y = (s.select(F.col("tab").alias(f"t{i}"), F.col("col").alias(f"c{i}"), F.col("family").alias(f"f{i}"), F.col("sketch").alias(f"s{i}")) for i in (1, 2))
    pairs = x.join(y, (F.col("f1") == F.col("f2")) & (F.col("t1") < F.col("t2")))
    both, either = F.theta_sketch_estimate(F.theta_intersection("s1", "s2")), F.theta_sketch_estimate(F.theta_union("s1", "s2"))
    return pairs.select("t1", "c1", "t2", "c2", (both / either).alias("jaccard")).where("jaccard > 0")


_MATCH = "t1 string, c1 string, t2 string, c2 string, jaccard double, step int"


def _greedy(frame: pd.DataFrame) -> pd.DataFrame:
    order = frame.assign(r=frame.jaccard.round(9)).sort_values(["r", "c1", "c2"], ascending=[False, True, True])
    left, right, rows = set(), set(), []
    for x in order.itertuples():
        if x.r > 0 and x.c1 not in left and x.c2 not in right:
            left.add(x.c1)
            right.add(x.c2)
            rows.append((x.t1, x.c1, x.t2, x.c2, x.jaccard, len(rows) + 1))
    return pd.DataFrame(rows, columns=["t1", "c1", "t2", "c2", "jaccard", "step"])


def _best(frame: pd.DataFrame) -> pd.DataFrame:
    """The matching of greatest sum, by shortest augmenting paths over potentials."""
    rows, cols = sorted(set(frame.c1)), sorted(set(frame.c2))
    n = max(len(rows), len(cols))
    cost = np.zeros((n + 1, n + 1))
    for x in frame.itertuples():
        cost[rows.index(x.c1) + 1, cols.index(x.c2) + 1] = -x.jaccard
    u, v, owner, way = np.zeros(n + 1), np.zeros(n + 1), np.zeros(n + 1, int), np.zeros(n + 1, int)
    for i in range(1, n + 1):
        owner[0], at = i, 0
        least, used = np.full(n + 1, np.inf), np.zeros(n + 1, bool)
        while True:
            used[at] = True
            slack = cost[owner[at]] - u[owner[at]] - v
            better = ~used & (slack < least)
            better[0] = False
            least[better], way[better] = slack[better], at
            free = np.where(used, np.inf, least)
            free[0] = np.inf
            nxt = int(np.argmin(free))
            step = free[nxt]
            u[owner[used]] += step
            v[used] -= step
            least[~used] -= step
            at = nxt
            if owner[at] == 0:
                break
        while at:
            owner[at], at = owner[way[at]], way[at]
    chosen = {(rows[owner[j] - 1], cols[j - 1]) for j in range(1, n + 1) if owner[j] - 1 < len(rows) and j - 1 < len(cols) and cost[owner[j], j] < 0}
    kept = frame[[(x.c1, x.c2) in chosen for x in frame.itertuples()]].sort_values(["c1", "c2"])
    return kept.assign(step=range(1, len(kept) + 1))[["t1", "c1", "t2", "c2", "jaccard", "step"]]


def match_columns(jaccard: DataFrame, method: str = "greedy") -> DataFrame:
    """One-to-one pairs of columns for each two tables; a group holds at most the product of two tables' widths."""
    make: Callable[[pd.DataFrame], pd.DataFrame] = {"greedy": _greedy, "optimal": _best}[method]
    return jaccard.groupBy("t1", "t2").applyInPandas(lambda f: make(f), _MATCH)


def value_similarity(jaccard: DataFrame, widths: DataFrame, method: str = "greedy") -> DataFrame:
    """a, b, sim: the matched columns' likeness over the greater number of columns; ``max`` takes the likest pair of columns instead."""
    if method == "max":
        return jaccard.groupBy(F.col("t1").alias("a"), F.col("t2").alias("b")).agg(F.max("jaccard").alias("sim"))
    sums = match_columns(jaccard, method).groupBy(F.col("t1").alias("a"), F.col("t2").alias("b")).agg(F.sum("jaccard").alias("s"))
    for x in "ab":
        sums = sums.join(F.broadcast(widths.select(F.col("tab").alias(x), F.col("width").alias(f"w{x}"))), x)
    return sums.select("a", "b", (F.col("s") / F.greatest("wa", "wb")).alias("sim"))


def table_widths(catalog: Catalog) -> DataFrame:
    """tab, width: columns of each table."""
    return catalog.spark.createDataFrame([(t, len(df.columns)) for t, df in catalog.tables.items()], "tab string, width int")


def similarity_of_values(catalog: Catalog, method: str = "greedy", masked: DataFrame | None = None, sketched: bool = False, sample: int | None = None) -> DataFrame:
    jaccard = sketch_jaccard(catalog) if sketched else column_jaccard(catalog, masked, sample)
    return value_similarity(jaccard, table_widths(catalog), method)


def labels_frame(spark: SparkSession, labels: dict[str, str], **more: str) -> DataFrame:
    """tab, cluster (and constant columns first) from a labelling."""
    names = [*more, "tab", "cluster"]
    return spark.createDataFrame([(*more.values(), t, c) for t, c in sorted(labels.items())], ", ".join(f"{n} string" for n in names))


def ranked(df: DataFrame, by: str, name: str = "rank", descending: bool = True) -> DataFrame:
    order = F.desc(by) if descending else F.asc(by)
    return df.withColumn(name, F.rank().over(Window.orderBy(order)))
