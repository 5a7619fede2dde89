"""Graph methods as DataFrame plans, for graphs that no single place should hold."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from itertools import count

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import kept
from .clustering import Clustering, Version, canonical, divide, first_best, mean_gap, neighbours, shares_from


def components(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """tab, cluster: the smallest name in each connected component of ``edges`` (u, v) over ``vertices`` (tab).

    Labels pass along edges and then jump to their label's label, so long paths need few rounds; a round is one join
    and one sum, and is written to the shared folder. It ends when no label changes.
    """
    both = kept(edges.select("u", "v").union(edges.select("v", "u")).distinct(), "edges")
    labels = kept(vertices.select("tab", F.col("tab").alias("cluster")).distinct(), "labels")
    while True:
        heard = both.join(labels, both.v == labels.tab).groupBy("u").agg(F.min("cluster").alias("heard"))
        nearer = labels.join(heard, labels.tab == heard.u, "left").select("tab", F.least("cluster", F.coalesce("heard", "cluster")).alias("cluster"))
        jump = nearer.select(F.col("tab").alias("cluster"), F.col("cluster").alias("next"))
        after = kept(nearer.join(jump, "cluster").select("tab", F.least("cluster", "next").alias("cluster")), "labels")
        changed = not after.exceptAll(labels).isEmpty()
        labels = after
        if not changed:
            return labels


def minimum_forest(vertices: DataFrame, pairs: DataFrame) -> DataFrame:
    """u, v, sim: the edges along which single link merges, found by joining each component to its likest neighbour, all at once.

    Equal similarities are ordered by the edge's names, so no cycle can arise.
    """
    spark = vertices.sparkSession
    edges = kept(pairs.select(F.col("a").alias("u"), F.col("b").alias("v"), F.round("sim", 9).alias("sim")).where("sim > 0"), "pairs")
    chosen = spark.createDataFrame([], "u string, v string, sim double")
    labels = vertices.select("tab", F.col("tab").alias("cluster")).distinct()
    while True:
        x, y = (labels.select(F.col("tab").alias(k), F.col("cluster").alias(f"c{k}")) for k in "uv")
        across = edges.join(x, "u").join(y, "v").where("cu <> cv").select("u", "v", "sim", "cu", "cv")
        ends = across.select(F.col("cu").alias("c"), "u", "v", "sim").union(across.select("cv", "u", "v", "sim"))
        key = F.struct((-F.col("sim")).alias("k"), "u", "v")
        best = ends.groupBy("c").agg(F.min(key).alias("b")).select("b.u", "b.v", (-F.col("b.k")).alias("sim")).distinct()
        best = kept(best, "best")
        if best.isEmpty():
            return chosen
        chosen = kept(chosen.union(best), "forest")
        labels = components(vertices, chosen.select("u", "v"))


def single_link(vertices: DataFrame, pairs: DataFrame, at_least: float) -> DataFrame:
    """tab, cluster: the version of single link at a similarity, which is a component of what reaches it."""
    return components(vertices, pairs.where(F.round("sim", 9) >= at_least).select(F.col("a").alias("u"), F.col("b").alias("v")))


def single_link_trace(vertices: DataFrame, pairs: DataFrame) -> list[tuple[str, str, float]]:
    """The merges of single link in order, as many as the items at most."""
    return [(r["u"], r["v"], r["sim"]) for r in minimum_forest(vertices, pairs).orderBy(F.desc("sim"), "u", "v").collect()]


#: Bytes of names and places up to which an adjacency is sent to all tasks.
ADJACENCY_BYTES = 1 << 28


def betweenness(vertices: DataFrame, edges: DataFrame, tasks: int = 16) -> tuple[DataFrame, DataFrame]:
    """(u, v, score) and (tab, score): sources are dealt over tasks, each sums the shares of its sources, and the tasks' sums meet in one aggregate.

    The adjacency goes to all tasks if its names and links, as counted before, need ``ADJACENCY_BYTES`` at most; a larger graph
    is scored by joins. A task returns a row for each edge and vertex, however many sources it has.
    """
    items = vertices.select("tab").distinct()
    size = items.agg(F.coalesce(F.sum(F.octet_length("tab") + 100), F.lit(0))).first()[0] + 400 * edges.count()
    if size > ADJACENCY_BYTES:
        return betweenness_by_joins(vertices, edges)
    spark = vertices.sparkSession
    near = spark.sparkContext.broadcast(neighbours([r["tab"] for r in items.collect()], [(r["u"], r["v"]) for r in edges.select("u", "v").collect()]))

    def shares(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total: Counter[tuple[str, str | None]] = Counter()
        for batch in batches:
            for s in batch["tab"]:
                e, v = shares_from(s, near.value)
                for pair, x in e.items():
                    total[pair] += x / 2
                for a, x in v.items():
                    total[a, None] += x / 2
        yield pd.DataFrame([(a, b, x) for (a, b), x in total.items()], columns=["u", "v", "score"])

    sums = items.repartition(tasks).mapInPandas(shares, "u string, v string, score double").groupBy("u", "v").agg(F.sum("score").alias("score"))
    on_edges = sums.where("v is not null")
    on_items = items.join(sums.where("v is null").select(F.col("u").alias("tab"), "score"), "tab", "left").select("tab", F.coalesce("score", F.lit(0.0)).alias("score"))
    return on_edges, on_items


def path_counts(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """s, t, far, paths: distance and number of shortest paths of all connected pairs, level by level as joins until no pair is new."""
    both = kept(edges.select("u", "v").union(edges.select("v", "u")).distinct(), "edges")
    seen = kept(vertices.select(F.col("tab").alias("s"), F.col("tab").alias("t"), F.lit(0).alias("far"), F.lit(1).cast("long").alias("paths")).distinct(), "paths")
    front = seen
    for far in count(1):
        step = front.join(both, front.t == both.u).groupBy("s", F.col("v").alias("t")).agg(F.sum("paths").alias("paths"))
        front = kept(step.join(seen.select("s", "t"), ["s", "t"], "left_anti").select("s", "t", F.lit(far).alias("far"), "paths"), "front")
        if front.isEmpty():
            break
        seen = kept(seen.unionByName(front), "paths")
    return seen


def betweenness_by_joins(vertices: DataFrame, edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The same scores from path counts alone: an edge or vertex is on a shortest path where distances add up."""
    p = path_counts(vertices, edges)
    a, b, c = (p.select(F.col("s").alias(f"s{k}"), F.col("t").alias(f"t{k}"), F.col("far").alias(f"far{k}"), F.col("paths").alias(f"paths{k}")) for k in "abc")
    both = edges.select("u", "v").union(edges.select("v", "u"))
    crossing = both.join(a, F.col("ta") == F.col("u")).join(b, F.col("sb") == F.col("v")).join(c, (F.col("sc") == F.col("sa")) & (F.col("tc") == F.col("tb"))).where("fara + 1 + farb = farc and sc <> tc")
    on_edges = crossing.groupBy(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).agg((F.sum(F.col("pathsa") * F.col("pathsb") / F.col("pathsc")) / 2).alias("score"))
    passing = a.join(b, F.col("ta") == F.col("sb")).join(c, (F.col("sc") == F.col("sa")) & (F.col("tc") == F.col("tb"))).where("fara + farb = farc and sa <> ta and ta <> tb and sc <> tc")
    scores = passing.groupBy(F.col("ta").alias("tab")).agg((F.sum(F.col("pathsa") * F.col("pathsb") / F.col("pathsc")) / 2).alias("score"))
    on_items = vertices.select("tab").distinct().join(scores, "tab", "left").select("tab", F.coalesce("score", F.lit(0.0)).alias("score"))
    return on_edges, on_items


def degrees(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    ends = edges.select(F.col("u").alias("tab")).union(edges.select("v")).groupBy("tab").agg(F.count("*").alias("degree"))
    return vertices.select("tab").distinct().join(ends, "tab", "left").select("tab", F.coalesce("degree", F.lit(0)).alias("degree"))


def triangles(edges: DataFrame) -> DataFrame:
    """a, b, c (a < b < c) whose three edges are there."""
    x, y, z = edges.select(F.col("u").alias("a"), F.col("v").alias("b")), edges.select(F.col("u").alias("b"), F.col("v").alias("c")), edges.select(F.col("u").alias("a"), F.col("v").alias("c"))
    return x.join(y, "b").join(z, ["a", "c"]).select("a", "b", "c")


def fiedler_by_power(vertices: DataFrame, edges: DataFrame, rounds: int = 1000, basis: int = 32, within: float = 1e-9) -> DataFrame:
    """tab, x: the second Laplacian vector of a connected graph that no place should hold, of length 1.

    Each round multiplies by L, one join with its entries and one sum, and makes the result orthogonal to the constant vector and to all
    earlier ones. The best combination of these comes from a small matrix held here (Lanczos); after ``basis`` of them it is the
    next start. It is returned when its residual is at most ``within`` times the largest eigenvalue's bound, else an error is raised.
    """
    degree = kept(degrees(vertices, edges), "degrees")
    n, most = degree.agg(F.count("*"), F.max("degree")).first()
    if n < 2 or not most:
        return degree.select("tab", F.lit(0.0).alias("x"))
    entries = edges.select("u", "v", F.lit(-1.0).alias("m")).union(edges.select("v", "u", F.lit(-1.0))).union(degree.select("tab", "tab", F.col("degree").cast("double")))
    entries = kept(entries, "entries")
    q, w = F.col("q"), F.col("w")
    dot = lambda k: F.aggregate(F.zip_with("q", F.array(*map(F.lit, k)), lambda x, y: x * y), F.lit(0.0), lambda x, y: x + y)

    def orthogonal(f: DataFrame, m: int) -> tuple[DataFrame, np.ndarray, float]:
        """tab, q, w with w freed of its ``m`` parts along q, those parts, and the length of what is left."""
        along = np.zeros(m)
        for _ in range(2):  # once leaves rounding errors
            k = [float(x) for x in f.agg(*[F.sum(q[i] * w) for i in range(m)]).first()]
            f, along = f.select("tab", "q", (w - dot(k)).alias("w")), along + k
        return f, along, float(f.agg(F.sqrt(F.sum(w * w))).first()[0])

    def added(f: DataFrame, length: float) -> DataFrame:
        return kept(f.select("tab", F.concat("q", F.array(w / length)).alias("q")), "basis")

    start, done = degree.select("tab", ((F.pmod(F.xxhash64("tab"), F.lit(1_000_003)) / 1_000_003.0) - 0.5).alias("w")), 0
    while True:
        f, _, length = orthogonal(start.select("tab", F.array(F.lit(1 / n**0.5)).alias("q"), "w"), 1)
        vectors, t = added(f, length), np.zeros((basis, basis))
        for m in range(1, basis + 1):
            last = vectors.select("tab", q[m].alias("x"))
            product = entries.join(last, entries.v == last.tab).groupBy("u").agg(F.sum(F.col("m") * F.col("x")).alias("w"))
            f, along, length = orthogonal(kept(vectors.join(product, vectors.tab == product.u).select("tab", "q", "w"), "product"), m + 1)
            t[:m, m - 1] = t[m - 1, :m] = along[1:]
            _, s = np.linalg.eigh(t[:m, :m])
            done += 1
            best = vectors.select("tab", dot([0.0, *map(float, s[:, 0])]).alias("w"))
            if length * abs(s[-1, 0]) <= within * 2 * most:
                return best.select("tab", F.col("w").alias("x"))
            if done >= rounds:
                raise ValueError(f"the second Laplacian vector has not converged after {rounds} rounds")
            if m < basis:
                vectors = added(f, length)
        start = kept(best, "vector")


def divide_by_component(vertices: DataFrame, edges: DataFrame, picker: str = "betweenness", quality: str = "link") -> DataFrame:
    """part, step, tab, cluster, removed: each component's divisive trace, one task per component; quality is left to the caller.

    Components do not influence each other's removals, so large catalogs are divided in parallel.
    """
    labels = components(vertices, edges)
    inside = edges.join(labels.withColumnRenamed("tab", "u"), "u").select("cluster", "u", "v")

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        pairs = list(zip(frame.u, frame.v, strict=True))
        result = divide(sorted({x for e in pairs for x in e}), pairs, picker, quality)
        return pd.DataFrame([(key[0], t, c, result.quality) for t, c in result.labels.items()], columns=["part", "tab", "cluster", "quality"])

    return inside.groupBy("cluster").applyInPandas(run, "part string, tab string, cluster string, quality double")


def versions_from_merges(items: list[str], sim: np.ndarray, merges: list[tuple[str, str, float]], singleton_intra: float = 0.0) -> Clustering:
    """Scores the versions that a list of merges gives, as the bottom-up merger does; stops where no similarity is positive."""
    groups = {x: [i] for i, x in enumerate(items)}
    of = {x: x for x in items}
    score = lambda: mean_gap(sim, list(groups.values()), singleton_intra)
    made = lambda: canonical([[items[i] for i in g] for g in groups.values()])
    trace = [Version(len(groups), score(), made())]
    for u, v, s in merges:
        a, b = sorted((of[u], of[v]))
        groups[a] = sorted(groups[a] + groups.pop(b))
        for x, c in list(of.items()):
            if c == b:
                of[x] = a
        trace.append(Version(len(groups), score(), made(), s))
    best = first_best(trace)
    return Clustering(trace[best].labels, trace[best].quality, trace)
