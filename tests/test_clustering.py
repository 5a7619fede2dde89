"""Clusterers and aggregation against brute force and their invariants."""

import random
from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from topicscope.operators import clustering, components, ensemble


def random_pairs(n: int, seed: int, steps: int = 10) -> tuple[list[str], list[tuple[str, str, float]]]:
    rng = random.Random(seed)
    items = [chr(97 + i) for i in range(n)]
    return items, [(a, b, rng.randrange(steps + 1) / steps) for a, b in combinations(items, 2)]


def slow_merge(items, pairs, linkage):
    """All cluster similarities anew at every step."""
    sim = {frozenset(p[:2]): p[2] for p in pairs}
    groups = [[x] for x in items]
    versions = [list(map(tuple, groups))]
    pick = {"single": max, "complete": min, "average": lambda v: sum(v) / len(v)}[linkage]
    while len(groups) > 1:
        best = max(combinations(range(len(groups)), 2), key=lambda p: (round(pick([sim[frozenset((a, b))] for a in groups[p[0]] for b in groups[p[1]]]), 9), -p[0], -p[1]))
        groups[best[0]] = sorted(groups[best[0]] + groups.pop(best[1]))
        versions.append(list(map(tuple, groups)))
    return versions


@pytest.mark.parametrize("linkage", ["single", "complete", "average"])
@pytest.mark.parametrize("seed", range(4))
def test_merging_equals_brute_force(linkage, seed):
    items, pairs = random_pairs(8, seed)
    result = clustering.agglomerate(items, pairs, linkage)
    want = slow_merge(items, pairs, linkage)
    assert [v.labels for v in result.trace] == [clustering.canonical(v) for v in want]
    assert [v.clusters for v in result.trace] == list(range(8, 0, -1))


@settings(max_examples=25, deadline=None)
@given(st.integers(2, 9), st.integers(0, 10_000))
def test_every_clusterer_returns_a_partition(n, seed):
    items, pairs = random_pairs(n, seed)
    edges = [(a, b) for a, b, s in pairs if s > 0.7]
    for result in [clustering.agglomerate(items, pairs, x) for x in ("single", "complete", "average")] + [clustering.divide(items, edges, p) for p in ("betweenness", "spectral")]:
        assert sorted(result.labels) == sorted(items) and all(result.labels[c] == c for c in result.labels.values())
        assert result.quality == max(round(v.quality, 9) for v in result.trace) or abs(result.quality - max(v.quality for v in result.trace)) < 1e-6


@settings(max_examples=25, deadline=None)
@given(st.integers(2, 8), st.integers(0, 10_000))
def test_centrality_sums(n, seed):
    items, pairs = random_pairs(n, seed)
    edges = [(a, b) for a, b, s in pairs if s > 0.6]
    near = clustering.neighbours(items, edges)
    far = {}
    for s in items:
        level, seen = {s}, {s: 0}
        while level:
            level = {y for x in level for y in near[x] if y not in seen}
            seen |= dict.fromkeys(level, max(seen.values()) + 1)
        far |= {(s, t): d for t, d in seen.items() if s < t}
    on_edges, on_items = clustering.betweenness(items, edges)
    assert sum(on_edges.values()) == pytest.approx(sum(far.values()))
    assert sum(on_items.values()) == pytest.approx(sum(d - 1 for d in far.values()))


def test_linkages_are_ordered():
    sim = np.random.default_rng(1).random((6, 6))
    for x, y in (([0, 1], [2, 3]), ([0], [4, 5]), ([1, 2, 3], [4, 5])):
        a, b, c = (clustering._between(k, sim, x, y) for k in ("single", "average", "complete"))
        assert a >= b >= c


def test_equal_inputs_come_back():
    labels = {"a": "a", "b": "a", "c": "c", "d": "c", "e": "e"}
    assert ensemble.meta_cluster({"x": labels, "y": labels, "z": labels}).labels == labels
    assert ensemble.meta_cluster({"x": labels, "y": labels}, {"x": 2.0, "y": 2.0}).labels == labels


@pytest.mark.parametrize("seed", range(6))
def test_aggregation_is_no_better_than_the_optimum(seed):
    rng = random.Random(seed)
    items = list("abcdef")
    inputs = {f"c{k}": clustering.canonical([[x for x in items if rng_of[x] == g] for g in set(rng_of.values())]) for k in range(3) for rng_of in [{x: rng.randrange(3) for x in items}]}
    least, _ = ensemble.best_partition(inputs)
    meta = ensemble.meta_cluster(inputs).labels
    assert sum(ensemble.distance(meta, p) for p in inputs.values()) >= least
    assert ensemble.distance(meta, meta) == 0


def test_stops():
    items = list("abcdef")
    pairs = [(a, b, 0.9 if (a < "d") == (b < "d") else 0.1) for a, b in combinations(items, 2)]
    two = clustering.canonical([list("abc"), list("def")])
    for quality in ("mean_gap", "elbow", "gap", "stability"):
        assert clustering.agglomerate(items, pairs, "average", quality).labels == two
    assert clustering.agglomerate(items, pairs, stop=2).labels == two and clustering.agglomerate(items, pairs, stop=0.5).labels == two
    assert clustering.agglomerate([], []).labels == {} and clustering.agglomerate(["a"], []).labels == {"a": "a"}
    with pytest.raises(ValueError):
        clustering.agglomerate(items, [("a", "b", 1.5)])


def test_plans_equal_the_local_methods(spark):
    items, pairs = random_pairs(9, 5, 100)
    v = spark.createDataFrame([(x,) for x in items], "tab string")
    edges = [(a, b) for a, b, s in pairs if s > 0.7]
    e = spark.createDataFrame(edges, "u string, v string")
    assert {r.tab: r.cluster for r in components.components(v, e).collect()} == clustering.canonical(clustering.connected(items, edges))
    on_edges, on_items = clustering.betweenness(items, edges)
    for found in (components.betweenness(v, e), components.betweenness_by_joins(v, e)):
        assert {(r.u, r.v): r.score for r in found[0].collect()} == pytest.approx(on_edges)
        assert {r.tab: r.score for r in found[1].collect()} == pytest.approx(on_items)
    merges = components.single_link_trace(v, spark.createDataFrame(pairs, "a string, b string, sim double"))
    local = clustering.agglomerate(items, pairs, "single")
    assert [m[2] for m in merges] == pytest.approx([x.merged_at for x in local.trace[1:] if x.merged_at > 0])
    assert components.versions_from_merges(items, clustering.dense(items, pairs), merges).labels == local.labels


def test_no_edges(spark):
    v = spark.createDataFrame([("a",), ("b",)], "tab string")
    none = spark.createDataFrame([], "u string, v string")
    assert {(r.tab, r.cluster) for r in components.components(v, none).collect()} == {("a", "a"), ("b", "b")}
    assert clustering.divide(["a", "b"], []).labels == {"a": "a", "b": "b"} and clustering.link_quality(["a"], [], {"a": "a"}) == 0
