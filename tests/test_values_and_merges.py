"""Values as they are compared, the one scan of a catalog, merging and boosting against brute force."""


import os
import shutil
import subprocess
import sys
import time

import numpy as np
import pytest

from topicscope.operators import clustering, ensemble, profile, represent
from topicscope.queries import QUERIES
from topicscope.sources.catalog import Catalog
from topicscope.streaming import upkeep


def test_extreme_numbers_are_values(spark):
    rows = [(1e33, 1), (float("inf"), 2), (float("nan"), 3), (1e-9, 4), (2e-9, 5), (2.0, 6), (-0.0, 7), (0.0, 8), (None, 9), (-1e33, 10)]
    c = Catalog(spark, {"a": spark.createDataFrame(rows, "x double, k int"), "b": spark.createDataFrame([(1e-9,), (2.0,)], "x double"), "none": spark.createDataFrame([], "x double")})
    by = {(r.tab, r.col): r for r in profile.profile_columns(c, exact=True).collect()}
    x = by["a", "x"]
    assert (x.n_rows, x.n_nulls, x.n_distinct) == (10, 1, 8) and x.lo == "-1.0E33" and x.hi in ("NaN", "Infinity")
    assert (by["none", "x"].n_rows, by["none", "x"].n_distinct) == (0, 0)
    assert [(r.t1, r.c1, r.t2, r.c2, r.jaccard) for r in represent.column_jaccard(c).collect()] == [("a", "x", "b", "x", 2 / 8)]
    assert {(r.tab, r.col) for r in profile.find_keys(profile.column_counts(c)).collect()} == {("a", "k"), ("b", "x")}


@pytest.mark.parametrize("key", ["m08_references_all_tables", "m18_column_jaccard_all_tables", "m02_profile_exact"])
def test_each_table_is_scanned_once(spark, small, key):
    df = QUERIES[key](spark, small)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan parquet") <= 14


def test_composite_keys(spark):
    rows = [(i // 10, i % 10, i % 3, None if i == 5 else i) for i in range(100)]
    df = spark.createDataFrame(rows, "a int, b int, c int, d int")
    assert profile.find_composite_keys(df) == [("a", "b")]
    assert profile.find_composite_keys(df.limit(0)) == []


def merged(items, pairs, linkage):
    sim, groups = clustering.dense(items, pairs), [[i] for i in range(len(items))]
    of = {"single": np.max, "complete": np.min, "average": np.mean}[linkage]
    out = [(clustering.mean_gap(sim, groups), groups)]
    while len(groups) > 1:
        best = max(((round(float(of(sim[np.ix_(groups[i], groups[j])])), 9), -i, -j) for i in range(len(groups)) for j in range(i + 1, len(groups))))
        i, j = -best[1], -best[2]
        groups = sorted([*(g for k, g in enumerate(groups) if k not in (i, j)), sorted(groups[i] + groups[j])], key=min)
        out.append((clustering.mean_gap(sim, groups), groups))
    return out


@pytest.mark.parametrize("linkage", ["single", "complete", "average"])
@pytest.mark.parametrize("seed", range(8))
def test_merges_equal_those_made_from_scratch(linkage, seed):
    rng = np.random.default_rng(seed)
    items = [f"t{i:02}" for i in range(1 + seed * 2)]
    draw = (lambda: float(rng.integers(0, 6)) / 5) if seed % 2 else lambda: float(rng.random())
    pairs = [(items[i], items[j], draw()) for i in range(len(items)) for j in range(i) if rng.random() < 0.8]
    found, want = clustering.agglomerate(items, pairs, linkage).trace, merged(items, pairs, linkage)
    assert [v.quality for v in found] == pytest.approx([q for q, _ in want])
    assert [v.labels for v in found] == [clustering.canonical([[items[i] for i in g] for g in groups]) for _, groups in want]


@pytest.mark.parametrize("linkage", ["single", "complete", "average"])
def test_name_clusters_of_the_given_tables(spark, small, linkage):
    from topicscope.queries.clusters import name_pairs
    from topicscope.sources.catalog import GIVEN

    items = sorted(GIVEN)
    want = merged(items, name_pairs(spark, small), linkage)
    best = max(range(len(want)), key=lambda i: (round(want[i][0], 9), -i))
    key = {"single": "c02", "complete": "c03", "average": "c04"}[linkage] + f"_names_{linkage}"
    assert {r.tab: r.cluster for r in QUERIES[key](spark, small).collect()} == clustering.canonical([[items[i] for i in g] for g in want[best][1]])
    if linkage == "average":
        assert [r.quality for r in QUERIES["c01_trace"](spark, small).collect()] == pytest.approx([round(q, 6) for q, _ in want])
        cut = next(g for _, g in want if len(g) == 4)
        assert {r.tab: r.cluster for r in QUERIES["c08_stop_at_4_clusters"](spark, small).collect()} == clustering.canonical([[items[i] for i in g] for g in cut])


def test_two_thousand_items():
    rng, n = np.random.default_rng(0), 2000
    items, m = [f"t{i:05}" for i in range(n)], np.random.default_rng(0).random((n, n))
    pairs = [(items[i], items[j], float(m[i, j])) for i in range(n) for j in range(i)]
    began = time.perf_counter()
    clustering.agglomerate(items, pairs, "average")
    assert time.perf_counter() - began < 60


@pytest.mark.parametrize("seed", range(4))
def test_divided_parts_equal_the_whole_graph(seed):
    rng = np.random.default_rng(seed)
    items = [f"v{i}" for i in range(9)]
    edges = [(items[i], items[j]) for i in range(9) for j in range(i) if rng.random() < 0.35]
    one, two = clustering.divide(items, edges), clustering.divide(items, edges, clustering.busiest_edge)
    assert one.labels == two.labels and [v.labels for v in one.trace] == [v.labels for v in two.trace]


def test_only_the_top_is_boosted():
    base = ensemble.build_tree([ensemble.Node(f"{k}{i}", k, k) for k in "xyz" for i in range(3)])
    rng = np.random.default_rng(3)
    labels = {n.name: {f"t{i}": f"c{rng.integers(3)}" for i in range(8)} for n in base.leaves()}
    top, every, plain = {}, {}, {}
    ensemble.aggregate_tree(base, labels, True, results=top)
    ensemble.aggregate_tree(base, labels, "everywhere", results=every)
    ensemble.aggregate_tree(base, labels, False, results=plain)
    inner = [c.name for c in base.children]
    assert len(inner) == 3 and all(top[n] == plain[n] for n in inner)
    assert top[base.name] == ensemble.meta_cluster({n: plain[n] for n in inner}, ensemble.boost({n: plain[n] for n in inner})).labels
    for c in base.children:
        own = {x.name: labels[x.name] for x in c.children}
        assert every[c.name] == ensemble.meta_cluster(own, ensemble.boost(own)).labels


def test_topics_follow_a_stream(spark, small):
    found = QUERIES["o42_triggered_reclustering"](spark, small).collect()
    events = spark.read.parquet(f"{small}/events.parquet").select("event_type", "user_id").distinct().collect()
    sets = {}
    for r in events:
        sets.setdefault(r.event_type, set()).add(r.user_id)
    pairs = [(a, b, len(sets[a] & sets[b]) / len(sets[a] | sets[b])) for a in sets for b in sets if a < b]
    assert {r.item: r.cluster for r in found} == clustering.agglomerate(sorted(sets), pairs, "average").labels
    assert {r.batches for r in found} == {4} and 1 <= found[0].reclustered <= 4
    none = upkeep.keep_topics(upkeep.events_in_files(spark, small).where("false"), "event_type", "user_id").collect()
    assert none == []


def test_the_rest_works_without_the_training_data_operators(tmp_path):
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(f"{root}/topicscope", tmp_path / "topicscope", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{root}/__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert len(q) > 250 and set(o) <= set(q) and not any(k.startswith('op') or k == 'pipeline' for k in q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={**os.environ, "PYTHONPATH": str(tmp_path)})
