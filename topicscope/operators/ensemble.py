"""Votes of clusterers, their aggregation, trees of aggregations, and run-time weights.

Labellings are DataFrames (clusterer, tab, cluster). Sums over pairs come from contingency counts - a cluster of n items
has n(n-1)/2 pairs - so no pair is made unless the votes themselves are wanted.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .clustering import Clustering, Labels, Linkage, agglomerate
from .components import components

Labelled = dict[str, Labels]


def choose2(n: Column) -> Column:
    return (n * (n - 1) / 2).cast("long")


def votes(labels: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """a, b, vote for pairs (a < b) that some clusterer puts together: the weighted share of clusterers that do."""
    w = labels.select("clusterer").distinct().withColumn("w", F.lit(1.0)) if weights is None else weights.select("clusterer", F.col("weight").cast("double").alias("w"))
    total = w.agg(F.sum("w").alias("all"))
    x, y = (labels.select("clusterer", "cluster", F.col("tab").alias(k)) for k in "ab")
    pairs = x.join(y, ["clusterer", "cluster"]).where("a < b").join(F.broadcast(w), "clusterer").groupBy("a", "b").agg(F.sum("w").alias("s"))
    return pairs.crossJoin(F.broadcast(total)).select("a", "b", (F.col("s") / F.col("all")).alias("vote"))  # one row


def profiles(labels: DataFrame) -> DataFrame:
    """profile, n: items with equal labels under all clusterers count as one, for catalogs with very many tables."""
    per = labels.groupBy("tab").agg(F.to_json(F.sort_array(F.collect_list(F.struct("clusterer", "cluster")))).alias("profile"))
    return per.groupBy("profile").agg(F.count("*").alias("n"))


def disagreement(labels: DataFrame) -> DataFrame:
    """x, y, d: on how many pairs of items two clusterers differ (x < y)."""
    own = labels.groupBy("clusterer", "cluster").agg(F.count("*").alias("n")).groupBy("clusterer").agg(F.sum(choose2(F.col("n"))).alias("together"))
    p, q = labels.select(F.col("clusterer").alias("x"), "tab", F.col("cluster").alias("cx")), labels.select(F.col("clusterer").alias("y"), "tab", F.col("cluster").alias("cy"))
    cells = p.join(q, "tab").where("x < y").groupBy("x", "y", "cx", "cy").agg(F.count("*").alias("n"))
    both = cells.groupBy("x", "y").agg(F.sum(choose2(F.col("n"))).alias("both"))
    for k in "xy":
        both = both.join(F.broadcast(own.select(F.col("clusterer").alias(k), F.col("together").alias(f"t{k}"))), k)
    return both.select("x", "y", (F.col("tx") + F.col("ty") - 2 * F.col("both")).cast("long").alias("d"))


def best_input(labels: DataFrame) -> DataFrame:
    """clusterer, total: the inputs by their disagreement with all others, the best first."""
    d = disagreement(labels)
    both = d.select(F.col("x").alias("clusterer"), "d").union(d.select("y", "d"))
    return both.groupBy("clusterer").agg(F.sum("d").alias("total")).orderBy("total", "clusterer")


def partitions(items: list[str]) -> Iterator[list[list[str]]]:
    """All ways to part the items, by where each next item goes."""
    if not items:
        yield []
        return
    for part in partitions(items[:-1]):
        for i in range(len(part)):
            yield [*part[:i], [*part[i], items[-1]], *part[i + 1 :]]
        yield [*part, [items[-1]]]


def distance(p: Labels, q: Labels) -> int:
    return sum((p[a] == p[b]) != (q[a] == q[b]) for a, b in combinations(sorted(p), 2))


def best_partition(inputs: Labelled, most: int = 10) -> tuple[int, list[Labels]]:
    """The least total disagreement and all partitions that have it, by trying every one; for few items only."""
    items = sorted(next(iter(inputs.values())))
    if len(items) > most:
        raise ValueError(f"exhaustive search takes at most {most} items")
    together = {pair: sum(x[pair[0]] == x[pair[1]] for x in inputs.values()) for pair in combinations(items, 2)}
    m, least, found = len(inputs), math.inf, []
    for part in partitions(items):
        of = {x: i for i, g in enumerate(part) for x in g}
        cost = sum(m - n if of[a] == of[b] else n for (a, b), n in together.items())
        if cost < least:
            least, found = cost, []
        if cost == least:
            found.append({x: min(g) for g in part for x in g})
    return int(least), found


def vote_pairs(inputs: Labelled, weights: dict[str, float] | None = None) -> list[tuple[str, str, float]]:
    items = sorted(next(iter(inputs.values())))
    w = weights or dict.fromkeys(inputs, 1.0)
    total = sum(w[k] for k in inputs)
    return [(a, b, sum(w[k] for k, x in inputs.items() if x[a] == x[b]) / total) for a, b in combinations(items, 2)]


def meta_cluster(inputs: Labelled, weights: dict[str, float] | None = None, linkage: Linkage = "single", quality: str | Callable = "mean_gap") -> Clustering:
    """Clusters the votes: no threshold is set, the number of clusters follows from the quality of the versions."""
    items = list(next(iter(inputs.values())))
    return agglomerate(items, [x for x in vote_pairs(inputs, weights) if x[2] > 0], linkage, quality)


def majority_aggregate(vertices: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """The baseline with a fixed threshold: components of the pairs with a larger share of votes."""
    linked = votes(labels).where(F.col("vote") > threshold).select(F.col("a").alias("u"), F.col("b").alias("v"))
    return components(vertices, linked)


def majority_average(inputs: Labelled, threshold: float = 0.5) -> Labels:
    """The same baseline as merging by mean votes while they exceed the threshold."""
    items = sorted(next(iter(inputs.values())))
    result = agglomerate(items, vote_pairs(inputs), "average")
    kept = [v for i, v in enumerate(result.trace) if i == 0 or all((x.merged_at or 0) > threshold + 1e-12 for x in result.trace[1 : i + 1])]
    return kept[-1].labels


# ---------------------------------------------------------------- run-time weights


def majority_pairs(labels: DataFrame) -> DataFrame:
    """a, b: pairs that more than half of the clusterers put together."""
    return votes(labels).where("vote > 0.5 + 1e-12").select("a", "b")


def rank_inputs(labels: DataFrame) -> DataFrame:
    """clusterer, found, psi, place: the share of the majority's pairs that each clusterer finds."""
    pairs = majority_pairs(labels)
    n = pairs.agg(F.count("*").alias("n"))
    x, y = labels.select("clusterer", F.col("tab").alias("a"), F.col("cluster").alias("ca")), labels.select("clusterer", F.col("tab").alias("b"), F.col("cluster").alias("cb"))
    hit = pairs.join(x, "a").join(y, ["b", "clusterer"]).groupBy("clusterer").agg(F.count_if(F.col("ca") == F.col("cb")).alias("found"))
    scored = labels.select("clusterer").distinct().join(hit, "clusterer", "left").crossJoin(F.broadcast(n)).select("clusterer", F.coalesce("found", F.lit(0)).alias("found"), F.when(F.col("n") > 0, F.coalesce("found", F.lit(0)) / F.col("n")).otherwise(0.0).alias("psi"))
    return scored.withColumn("place", F.row_number().over(Window.orderBy(F.desc("psi"), "clusterer")))


def vote_correlation(labels: DataFrame) -> DataFrame:
    """x, y, rho over all pairs of items, from counts; null where a voter is constant."""
    items = labels.agg(F.count_distinct("tab").alias("k")).select(choose2(F.col("k")).cast("double").alias("all"))
    own = labels.groupBy("clusterer", "cluster").agg(F.count("*").alias("n")).groupBy("clusterer").agg(F.sum(choose2(F.col("n"))).cast("double").alias("t"))
    p, q = labels.select(F.col("clusterer").alias("x"), "tab", F.col("cluster").alias("cx")), labels.select(F.col("clusterer").alias("y"), "tab", F.col("cluster").alias("cy"))
    both = p.join(q, "tab").where("x < y").groupBy("x", "y", "cx", "cy").agg(F.count("*").alias("n")).groupBy("x", "y").agg(F.sum(choose2(F.col("n"))).cast("double").alias("b"))
    for k in "xy":
        both = both.join(F.broadcast(own.select(F.col("clusterer").alias(k), F.col("t").alias(f"t{k}"))), k)
    n, b, tx, ty = F.col("all"), F.col("b"), F.col("tx"), F.col("ty")
    spread = F.sqrt(tx * (n - tx) * ty * (n - ty))
    return both.crossJoin(F.broadcast(items)).select("x", "y", F.when(spread > 0, (n * b - tx * ty) / spread).alias("rho"))


def psi_scores(inputs: Labelled) -> dict[str, float]:
    solution = [(a, b) for a, b, v in vote_pairs(inputs) if v > 0.5 + 1e-12]
    return {k: sum(x[a] == x[b] for a, b in solution) / len(solution) if solution else 0.0 for k, x in inputs.items()}


def correlation(p: Labels, q: Labels) -> float | None:
    pairs = list(combinations(sorted(p), 2))
    n = len(pairs)
    tx, ty = sum(p[a] == p[b] for a, b in pairs), sum(q[a] == q[b] for a, b in pairs)
    both = sum(p[a] == p[b] and q[a] == q[b] for a, b in pairs)
    spread = math.sqrt(tx * (n - tx) * ty * (n - ty))
    return (n * both - tx * ty) / spread if spread else None


def boost(inputs: Labelled, k: int | None = None, rho: float = 0.3, weight: float = 2.0, k_limits: str = "candidates", guard_constant: bool = False) -> dict[str, float]:
    """Weights of the inputs: the best by majority recall, then each next one that is not highly correlated with those chosen.

    ``k`` (half the inputs plus one by default) limits how many are looked at (``candidates``) or chosen (``boosted``).
    ``guard_constant`` passes over voters that put all items together or all apart.
    """
    k = len(inputs) // 2 + 1 if k is None else k
    psi = psi_scores(inputs)
    order = sorted(inputs, key=lambda x: (-round(psi[x], 9), x))
    if guard_constant:
        order = [x for x in order if 1 < len(set(inputs[x].values())) < len(inputs[x])]
    chosen: list[str] = []
    for x in order[:k] if k_limits == "candidates" else order:
        if len(chosen) == k:
            break
        if all((c := correlation(inputs[x], inputs[y])) is None or abs(c) < rho for y in chosen):
            chosen.append(x)
    return {x: weight if x in chosen else 1.0 for x in inputs}


# ---------------------------------------------------------------- trees of aggregations


@dataclass
class Node:
    """A clusterer: a base one (leaf) or the aggregation of its children."""

    name: str
    kind: str = ""
    representation: str = ""
    children: list[Node] = field(default_factory=list)

    def leaves(self) -> list[Node]:
        return [x for c in self.children for x in c.leaves()] if self.children else [self]


def similarity_level(a: Node, b: Node) -> int:
    """1: same representation, 2: same kind, 3: different kinds; the least similar leaves decide."""
    return max(1 if x.representation == y.representation else 2 if x.kind == y.kind else 3 for x in a.leaves() for y in b.leaves())


def build_tree(base: list[Node]) -> Node:
    """Aggregates what is most alike first, each class of that level by an aggregation of its own, until one is left."""
    current, made = list(base), 0
    while len(current) > 1:
        level = min(similarity_level(a, b) for a, b in combinations(current, 2))
        groups: list[list[Node]] = []
        for x in current:
            home = next((g for g in groups if all(similarity_level(x, y) <= level for y in g)), None)
            home.append(x) if home else groups.append([x])
        current = []
        for g in groups:
            if len(g) == 1:
                current += g
            else:
                made += 1
                first = g[0].leaves()[0]
                current.append(Node(f"meta_{first.representation if level == 1 else first.kind if level == 2 else 'all'}", first.kind, first.representation, g))
    return current[0]


def flat_tree(base: list[Node]) -> Node:
    return Node("meta_flat", "all", "all", list(base))


def tree_level(node: Node) -> int:
    """The depth of the deepest aggregation."""
    return 1 + max(map(tree_level, node.children)) if node.children else 0


def aggregate_tree(node: Node, base: Labelled, boosted: bool | str = False, linkage: Linkage = "single", results: Labelled | None = None, top: bool = True, **boosting) -> Labels:
    """Aggregates bottom up; independent branches run side by side. ``results`` receives every node's labels.

    ``boosted`` weighs the inputs of the tree's root, which is the reported system; with ``"everywhere"`` those of every node of more than two.
    """
    out = results if results is not None else {}
    if not node.children:
        out[node.name] = base[node.name]
        return base[node.name]
    with ThreadPoolExecutor(max_workers=8) as pool:
        parts = list(pool.map(lambda c: aggregate_tree(c, base, boosted, linkage, out, False, **boosting), node.children))
    inputs = {c.name: p for c, p in zip(node.children, parts, strict=True)}
    weights = boost(inputs, **boosting) if (boosted == "everywhere" or boosted and top) and len(inputs) > 2 else None
    out[node.name] = meta_cluster(inputs, weights, linkage).labels
    return out[node.name]


def tree_rows(node: Node, parent: str | None = None, depth: int = 0) -> list[tuple[str, str | None, int, str]]:
    return [(node.name, parent, depth, node.kind), *(r for c in node.children for r in tree_rows(c, node.name, depth + 1))]


def as_labelled(rows: Iterable) -> Labelled:
    out: Labelled = {}
    for r in rows:
        out.setdefault(r["clusterer"], {})[r["tab"]] = r["cluster"]
    return out
