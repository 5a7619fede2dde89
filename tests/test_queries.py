"""Queries against their SQL on the smallest tables; catalogs with nulls, empty tables and other oddities."""

import os

import duckdb
import pytest

from topicscope.operators import profile, represent
from topicscope.queries import ORACLES, QUERIES
from topicscope.sources.catalog import GIVEN, Catalog, abbreviations, derived

#: One of each kind; the driver runs all.
SAMPLE = ["m02_profile_exact", "m05_keys", "m08_references", "m10_references_gated", "m15_similarity_cosine", "m18_column_jaccard", "m19_greedy_matching", "m20_value_similarity", "c06_mean_gap", "c10_components", "c11_edge_betweenness", "a14_recall_ranks", "t03_representatives", "e01_scores_fine6", "e08_adjusted_rand_and_information", "o12_as_of_join", "o38_tumbling_windows", "o45_table_function"]


@pytest.fixture(scope="module")
def duck(small):
    c = duckdb.connect()
    for t in GIVEN:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return c


def plain(rows, names):
    out = []
    for r in rows:
        out.append(tuple(round(float(x), 5) if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x) for x in (r[n] for n in names)))
    return sorted(out, key=str)


@pytest.mark.parametrize("key", SAMPLE)
def test_query_equals_its_sql(spark, small, duck, key):
    got = duck.execute(ORACLES[key])
    names = [d[0] for d in got.description]
    want = [dict(zip(names, r, strict=True)) for r in got.fetchall()]
    frame = QUERIES[key](spark, small)
    assert sorted(frame.columns) == sorted(names)
    assert plain(frame.collect(), names) == plain(want, names)


def test_every_checked_query_exists():
    assert set(ORACLES) <= set(QUERIES) and len(QUERIES) > 200
    assert all(os.path.basename(k) == k for k in QUERIES)


def test_nulls_and_empty_tables(spark, small):
    for which in ("cat_nulls", "cat_empty"):
        c = derived(spark, small, which)
        p = {(r.tab, r.col): r for r in profile.profile_columns(c, exact=True).collect()}
        refs = {(r.src_table, r.src_col) for r in represent.find_references(c).collect()}
        assert ("lineitem", "l_suppkey") in refs
        if which == "cat_nulls":
            assert p["orders", "o_custkey"].n_nulls > 0
        else:
            assert p["region", "r_nothing"].n_distinct == 0 and p["vacant", "r_name"].n_rows == 0
            assert not {r.tab for r in profile.find_keys(profile.profile_columns(c, exact=True)).collect()} & {"vacant"}


def test_references_pass_all_conditions_one_by_one(spark, small):
    c = Catalog.from_parquet(spark, small, ("nation", "region", "customer"))
    for r in represent.find_references(c).collect():
        a, b = (set(x[0] for x in c.tables[t].select(k).dropna().distinct().collect()) for t, k in ((r.dst_table, r.dst_col), (r.src_table, r.src_col)))
        assert b <= a and len(b) > 2 and len(b) > 0.8 * len(a)


def test_optimal_matching_is_at_least_greedy(spark, small):
    j = represent.column_jaccard(Catalog.from_parquet(spark, small, ("nation", "customer", "supplier", "orders")))
    total = lambda m: {(r.t1, r.t2): r.s for r in represent.match_columns(j, m).groupBy("t1", "t2").sum("jaccard").withColumnRenamed("sum(jaccard)", "s").collect()}
    greedy, best = total("greedy"), total("optimal")
    assert all(best[k] >= greedy[k] - 1e-9 for k in greedy)


def test_abbreviated_names_stay_apart():
    from topicscope.queries.sqltext import SCHEMA

    for t, columns in SCHEMA.items():
        assert len(set(abbreviations([c for c, _ in columns]).values())) == len(columns), t


def test_plans_hold_no_python_on_the_value_path(spark, small):
    c = Catalog.from_parquet(spark, small, ("orders", "customer"))
    plan = represent.reference_candidates(c)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan
