"""Queries of the base clusterers (C) and the aggregations (A)."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import invoice
from ..operators import clustering, components, ensemble, represent
from ..operators.clustering import Labels
from ..plans import discover
from ..sources.catalog import GIVEN, STAR, Catalog
from ..sources.shared import kept
from . import sqltext as q
from .model import full, rounded
from .registry import add, query


def labels_of(spark: SparkSession, labels: Labels) -> DataFrame:
    return represent.labels_frame(spark, labels)


def name_pairs(spark: SparkSession, sf_dir: str, tables=GIVEN) -> list:
    w = represent.weight_tokens(represent.schema_tokens(full(spark, sf_dir, tables)))
    return [tuple(r) for r in represent.vector_similarity(w).collect()]


def invoice_pairs(spark: SparkSession) -> list:
    c = Catalog(spark, {t: spark.createDataFrame([], "x int") for t in invoice.TABLES})
    return [tuple(r) for r in represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(c, ("table",)))).collect()]


def trace_frame(spark: SparkSession, result: clustering.Clustering) -> DataFrame:
    rows = [(v.clusters, round(v.quality, 6), None if v.merged_at is None else round(v.merged_at, 6)) for v in result.trace]
    return spark.createDataFrame(rows, "clusters int, quality double, merged_at double")


for _l in ("single", "complete", "average"):
    add(f"c0{('single', 'complete', 'average').index(_l) + 2}_names_{_l}", lambda s, d, x=_l: labels_of(s, clustering.agglomerate(sorted(GIVEN), name_pairs(s, d), x).labels))
add("c01_trace", lambda s, d: trace_frame(s, clustering.agglomerate(sorted(GIVEN), name_pairs(s, d), "average")))
add("c02_worked_single_link", lambda s, d: labels_of(s, clustering.agglomerate(list(invoice.TABLES), invoice_pairs(s), "single").labels), q.expected_labels("B2"))
add("c03_worked_complete_link", lambda s, d: labels_of(s, clustering.agglomerate(list(invoice.TABLES), invoice_pairs(s), "complete").labels), q.expected_labels("B1"))


@query("c02_single_link_components", f"WITH RECURSIVE {q.vector()}, {q.vertices()}, edg AS (SELECT a AS u, b AS v FROM sim WHERE round(sim, 9) >= 0.2), {q.component_ctes()} SELECT * FROM comp")
def single_link_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The version of single link at a similarity of .2, found by components."""
    c = full(spark, sf_dir)
    sim = represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(c)))
    return components.single_link(c.schema_rows().select("tab").distinct(), sim, 0.2)


@query("c02_minimum_forest")
def forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = full(spark, sf_dir)
    sim = represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(c)))
    return rounded(components.minimum_forest(c.schema_rows().select("tab").distinct(), sim), "sim")


@query("c05_user_linkage")
def user_linkage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A linkage of one's own: the mean of the largest and the smallest similarity."""
    def middle(sim, x, y) -> float:
        block = sim[x][:, y]
        return float((block.max() + block.min()) / 2)

    return labels_of(spark, clustering.agglomerate(sorted(GIVEN), name_pairs(spark, sf_dir), middle).labels)


_GAP_SQL = (
    f"WITH {q.vector()}, {q.gold('fine6')}, sy AS (SELECT a, b, sim FROM sim UNION ALL SELECT b, a, sim FROM sim), sz AS (SELECT topic, count(*) AS n FROM gold GROUP BY topic), "
    "ps AS (SELECT x.topic AS p, y.topic AS r, coalesce(sum(sy.sim), 0) AS s FROM gold x JOIN gold y ON x.tab <> y.tab LEFT JOIN sy ON a = x.tab AND b = y.tab GROUP BY ALL), "
    "me AS (SELECT p, r, s / CASE WHEN p = r THEN i.n * (i.n - 1) ELSE i.n * o.n END AS m FROM ps JOIN sz i ON i.topic = p JOIN sz o ON o.topic = r), "
    "pt AS (SELECT z.topic, z.n, coalesce((SELECT m FROM me WHERE p = z.topic AND r = z.topic), 0) AS inside, (SELECT max(m) FROM me WHERE p = z.topic AND r <> z.topic) AS outside FROM sz z) "
    "SELECT round(sum(n * (inside - outside)) / sum(n), 6) AS quality FROM pt"
)


@query("c06_mean_gap", _GAP_SQL)
def mean_gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The quality of the experts' six topics under the name vectors, as a plan."""
    from ..functions.gold import gold_frame

    gold = gold_frame(spark, "fine6")
    sim = represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(full(spark, sf_dir))))
    both = sim.union(sim.select("b", "a", "sim"))
    sizes = gold.groupBy("topic").agg(F.count("*").alias("n"))
    x, y = gold.select(F.col("tab").alias("a"), F.col("topic").alias("p")), gold.select(F.col("tab").alias("b"), F.col("topic").alias("r"))
    sums = both.join(x, "a").join(y, "b").groupBy("p", "r").agg(F.sum("sim").alias("s"))
    grid = sizes.select(F.col("topic").alias("p"), F.col("n").alias("np")).crossJoin(sizes.select(F.col("topic").alias("r"), F.col("n").alias("nr")))  # topics x topics
    means = grid.join(sums, ["p", "r"], "left").withColumn("m", F.coalesce("s", F.lit(0.0)) / F.when(F.col("p") == F.col("r"), F.greatest(F.col("np") * (F.col("np") - 1), F.lit(1))).otherwise(F.col("np") * F.col("nr")))
    per = means.groupBy("p", "np").agg(F.max(F.when(F.col("p") == F.col("r"), F.col("m"))).alias("inside"), F.max(F.when(F.col("p") != F.col("r"), F.col("m"))).alias("outside"))
    return per.agg(F.round(F.sum(F.col("np") * (F.col("inside") - F.col("outside"))) / F.sum("np"), 6).alias("quality"))


_META_TRACE = ((9, -0.9259), (8, -0.7037), (7, -0.4815), (6, -0.1111), (5, 0.1852), (4, 0.5370), (3, 0.7963), (2, 0.5556), (1, 0.25))


@query("c06_worked_qualities", "SELECT * FROM (VALUES " + ", ".join(f"({n}, {x}::DOUBLE)" for n, x in _META_TRACE) + ") AS x(clusters, quality)")
def worked_qualities(spark: SparkSession, sf_dir: str) -> DataFrame:
    result = ensemble.meta_cluster(invoice.labelled())
    return spark.createDataFrame([(v.clusters, round(v.quality, 4)) for v in result.trace], "clusters int, quality double")


for _s in ("elbow", "gap", "stability"):
    add(f"c07_stop_{_s}", lambda s, d, x=_s: labels_of(s, clustering.agglomerate(sorted(GIVEN), name_pairs(s, d), "average", x).labels))
add("c08_stop_at_4_clusters", lambda s, d: labels_of(s, clustering.agglomerate(sorted(GIVEN), name_pairs(s, d), "average", stop=4).labels))
add("c08_stop_at_similarity", lambda s, d: labels_of(s, clustering.agglomerate(sorted(GIVEN), name_pairs(s, d), "single", stop=0.2).labels), f"WITH RECURSIVE {q.vector()}, {q.vertices()}, edg AS (SELECT a AS u, b AS v FROM sim WHERE sim >= 0.2), {q.component_ctes()} SELECT * FROM comp")


def star_edges(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    c = full(spark, sf_dir, STAR)
    return c.schema_rows().select("tab").distinct(), represent.linkage_graph(represent.find_references(c))


def local_edges(edges: DataFrame) -> list[tuple[str, str]]:
    return [(r["u"], r["v"]) for r in edges.collect()]


add("c09_divide_betweenness", lambda s, d: labels_of(s, clustering.divide(sorted(STAR), local_edges(star_edges(s, d)[1]), "betweenness").labels))
add("c09_divide_spectral", lambda s, d: labels_of(s, clustering.divide(sorted(STAR), local_edges(star_edges(s, d)[1]), "spectral").labels))
add("c09_worked_divisive", lambda s, d: labels_of(s, clustering.divide(list(invoice.TABLES), invoice.EDGES, "betweenness").labels), q.expected_labels("B3"))
add("c09_divide_by_component", lambda s, d: rounded(components.divide_by_component(*star_edges(s, d)), "quality"))


@query("c10_components", f"WITH RECURSIVE {q.graph(GIVEN)}, {q.vertices(GIVEN)}, {q.component_ctes()} SELECT * FROM comp")
def connected(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = full(spark, sf_dir)
    return components.components(c.schema_rows().select("tab").distinct(), represent.linkage_graph(represent.find_references(c)))


_STAR_PATHS = f"WITH RECURSIVE {q.graph(STAR)}, {q.vertices(STAR)}, {q.PATHS} "
add("c11_edge_betweenness", lambda s, d: rounded(components.betweenness(*star_edges(s, d))[0], "score"), _STAR_PATHS + q.ON_EDGES)
add("c11_edge_betweenness_by_joins", lambda s, d: rounded(components.betweenness_by_joins(*star_edges(s, d))[0], "score"), _STAR_PATHS + q.ON_EDGES)
add(
    "c11_worked_betweenness", lambda s, d: rounded(components.betweenness(invoice.vertices_frame(s), invoice.edges_frame(s))[0], "score"),
    f"WITH RECURSIVE {q.INVOICE_EDGES}, {q.INVOICE_VERTICES}, {q.PATHS} {q.ON_EDGES}",
)


@query("c12_worked_spectral_split", "SELECT * FROM (VALUES ('Product'), ('ProductCategory'), ('Category')) AS x(tab)")
def worked_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The side of the second Laplacian vector that holds Category."""
    _, v = clustering.fiedler(list(invoice.TABLES), invoice.EDGES)
    return spark.createDataFrame([(t,) for t in invoice.TABLES if v[t] * v["Category"] > 0], "tab string")


add("c12_second_eigenvalue", lambda s, d: s.createDataFrame([(round(clustering.fiedler(list(invoice.TABLES), invoice.EDGES)[0], 4),)], "value double"), "SELECT 0.2217::DOUBLE AS value")
add("c12_split_by_power_iteration", lambda s, d: components.fiedler_by_power(invoice.vertices_frame(s), invoice.edges_frame(s)).withColumn("side", F.signum("x") * F.signum(F.max(F.when(F.col("tab") == "Category", F.col("x"))).over(Window.partitionBy()))).where("side > 0").select("tab"), "SELECT * FROM (VALUES ('Product'), ('ProductCategory'), ('Category')) AS x(tab)")


@query("c13_zero_entries", "SELECT * FROM (VALUES ('negative', 'a', 'b'), ('positive', 'b', 'c')) AS x(zero_side, u, v)")
def zero_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cut of a path of three under both rules for zero entries."""
    rows = [(z, *e) for z in ("negative", "positive") for e in clustering.spectral_cut(["a", "b", "c"], [("a", "b"), ("b", "c")], z)]
    return spark.createDataFrame(rows, "zero_side string, u string, v string")


def _link_sql(touch: str) -> str:
    return (
        f"WITH {q.graph(STAR)}, {q.gold('fine6', STAR)}, e AS (SELECT u, v, p.topic AS cu, r.topic AS cv FROM edg JOIN gold p ON p.tab = u JOIN gold r ON r.tab = v), n AS (SELECT count(*)::DOUBLE AS n FROM e), "
        f"t AS (SELECT topic, (SELECT count(*) FROM e WHERE cu = topic AND cv = topic) AS inside, (SELECT {touch} FROM e) AS touching FROM (SELECT DISTINCT topic FROM gold)) SELECT round(sum(inside / n - (touching / n) ** 2), 6) AS quality FROM t, n"
    )


def _quality(spark: SparkSession, sf_dir: str, shares: bool) -> DataFrame:
    from ..functions.gold import gold_frame

    gold = gold_frame(spark, "fine6", list(STAR))
    _, edges = star_edges(spark, sf_dir)
    x, y = (gold.select(F.col("tab").alias(k), F.col("topic").alias(f"c{k}")) for k in "uv")
    e = edges.join(x, "u").join(y, "v")
    ends = e.select(F.explode(F.array("cu", "cv") if shares else F.array_distinct(F.array("cu", "cv"))).alias("topic"), (F.col("cu") == F.col("cv")).alias("inner"))
    n = edges.agg(F.count("*").alias("n"))
    per = ends.groupBy("topic").agg((F.count("*") * (0.5 if shares else 1.0)).alias("touching"), (F.count_if("inner") * (0.5 if shares else 1.0)).alias("inside"))
    return per.crossJoin(n).agg(F.round(F.sum(F.col("inside") / F.col("n") - F.pow(F.col("touching") / F.col("n"), F.lit(2.0))), 6).alias("quality"))


add("c14_link_quality", lambda s, d: _quality(s, d, False), _link_sql("count(*) FILTER (WHERE cu = topic OR cv = topic)"))
add("c15_degree_quality", lambda s, d: _quality(s, d, True), _link_sql("0.5 * (count(*) FILTER (WHERE cu = topic) + count(*) FILTER (WHERE cv = topic))"))
add("c14_worked_quality", lambda s, d: s.createDataFrame([(v.clusters, round(v.quality, 4)) for v in clustering.divide(list(invoice.TABLES), invoice.EDGES).trace][:4], "clusters int, quality double"), "SELECT * FROM (VALUES (1, 0.0::DOUBLE), (2, 0.1719::DOUBLE), (3, 0.2188::DOUBLE), (4, 0.0781::DOUBLE)) AS x(clusters, quality)")


@query("c16_factory")
def factory(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = discover.shared_model(spark, sf_dir, "cat_core")
    made = discover.make_clusterers([("table_names", "average"), ("names", "complete"), ("references", "betweenness")])
    return ensemble_frame(spark, {c.name: c.run(model).labels for c in made})


def ensemble_frame(spark: SparkSession, labelled: dict[str, Labels]) -> DataFrame:
    return spark.createDataFrame([(k, t, c) for k, x in labelled.items() for t, c in sorted(x.items())], "clusterer string, tab string, cluster string")


add("c17_eight_clusterers", lambda s, d: ensemble_frame(s, discover.shared_base(s, d, "cat_all")[1]))


@query("c18_registered_clusterer", f"WITH {q.schema(GIVEN)} SELECT tab, min(tab) OVER (PARTITION BY k) AS cluster FROM (SELECT tab, min(family) AS k FROM sch GROUP BY tab)")
def registered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A clusterer of one's own: tables whose least column class is the same."""
    def by_class(model: discover.Model, _: str) -> clustering.Clustering:
        least: dict[str, str] = {}
        for a in model.catalog.attributes():
            least[a.table] = min(a.family, least.get(a.table, a.family))
        return clustering.Clustering(clustering.canonical([[t for t in least if least[t] == k] for k in set(least.values())]), 0.0)

    discover.register_clusterer("least_class", by_class)
    return labels_of(spark, discover.Clusterer("names", "least_class").run(discover.shared_model(spark, sf_dir, "cat_all")).labels)


# ---------------------------------------------------------------- aggregations

LAB = q.invoice_labels()
VOTES = "mem AS (SELECT count(DISTINCT clusterer)::DOUBLE AS m FROM lab), vot AS (SELECT x.tab AS a, y.tab AS b, count(*) AS n FROM lab x JOIN lab y ON x.clusterer = y.clusterer AND x.cluster = y.cluster AND x.tab < y.tab GROUP BY ALL)"


def content_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """clusterer, tab, cluster of the star's tables by what they hold: as many digits in the number of rows, in a row's mean number of characters of text, in the number of the last column's values."""
    found = None
    catalog = Catalog.from_parquet(spark, sf_dir, STAR)
    for n, df in catalog.tables.items():
        text = [F.coalesce(F.length(a.name), F.lit(0)).cast("long") for a in catalog.attributes() if a.table == n and a.family == "textual"]
        chars = F.coalesce(F.sum(sum(text, F.lit(0).cast("long"))), F.lit(0))
        row = df.agg(F.count("*").alias("rows"), chars.alias("chars"), F.count_distinct(df.columns[-1]).alias("kinds"))
        row = row.select(F.lit(n).alias("tab"), "rows", F.expr("chars div greatest(rows, 1)").alias("text"), "kinds")
        found = row if found is None else found.unionByName(row)
    return found.unpivot("tab", ["rows", "text", "kinds"], "clusterer", "n").select("clusterer", "tab", F.length(F.col("n").cast("string")).cast("string").alias("cluster"))


def content(spark: SparkSession, sf_dir: str) -> ensemble.Labelled:
    return ensemble.as_labelled(sorted(content_labels(spark, sf_dir).collect(), key=lambda r: (r["clusterer"], r["tab"])))


def content_and_meta(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = content(spark, sf_dir)
    return ensemble_frame(spark, found | {"meta": ensemble.meta_cluster(found).labels})


CONTENT = q.content_labels()
add("a01_votes", lambda s, d: rounded(ensemble.votes(content_labels(s, d)), "vote"), f"WITH {CONTENT}, {VOTES} SELECT a, b, round(n / m, 6) AS vote FROM vot, mem")
add("a01_weighted_votes", lambda s, d: rounded(ensemble.votes(content_labels(s, d), s.createDataFrame([("rows", 1.0), ("text", 2.0), ("kinds", 1.0)], "clusterer string, weight double")), "vote"), f"WITH {CONTENT}, {VOTES.replace('count(*) AS n', 'sum(CASE WHEN x.clusterer = ' + chr(39) + 'text' + chr(39) + ' THEN 2 ELSE 1 END) AS n')} SELECT a, b, round(n / 4.0, 6) AS vote FROM vot")
_DIS = "pr AS (SELECT x.clusterer AS x, y.clusterer AS y, p.tab AS a, r.tab AS b FROM (SELECT DISTINCT clusterer FROM lab) x JOIN (SELECT DISTINCT clusterer FROM lab) y ON x.clusterer < y.clusterer, (SELECT DISTINCT tab FROM lab) p JOIN (SELECT DISTINCT tab FROM lab) r ON p.tab < r.tab)"
_SAME = "(SELECT count(DISTINCT cluster) = 1 FROM lab WHERE clusterer = {k} AND tab IN (a, b))"
_CONTENT_META = f"WITH RECURSIVE {q.content_labels('base')}, {q.meta('base')}, lab AS (SELECT * FROM base UNION ALL SELECT 'meta', tab, cluster FROM meta), {_DIS}"
add("a02_disagreement", lambda s, d: ensemble.disagreement(content_and_meta(s, d)), f"{_CONTENT_META} SELECT x, y, count(*) FILTER (WHERE {_SAME.format(k='x')} <> {_SAME.format(k='y')}) AS d FROM pr GROUP BY x, y")
add(
    "a02_worked_disagreement", lambda s, d: ensemble.disagreement(content_and_meta(s, d)).where("x = 'meta' or y = 'meta'").select(F.when(F.col("x") == "meta", F.col("y")).otherwise(F.col("x")).alias("x"), "d"),
    f"{_CONTENT_META} SELECT CASE WHEN x = 'meta' THEN y ELSE x END AS x, count(*) FILTER (WHERE {_SAME.format(k='x')} <> {_SAME.format(k='y')}) AS d FROM pr WHERE 'meta' IN (x, y) GROUP BY ALL",
)


@query("a02_disagreement_of_the_eight")
def disagreement_of_eight(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ensemble.disagreement(ensemble_frame(spark, discover.shared_base(spark, sf_dir, "cat_all")[1]))


#: Every partition of the tables as a list of cluster numbers; of the best ones, the first by its tables' clusters.
_ALL_PARTITIONS = (
    f"WITH RECURSIVE {CONTENT}, {VOTES}, it AS (SELECT tab, row_number() OVER (ORDER BY tab) AS i FROM (SELECT DISTINCT tab FROM lab)), "
    "par AS (SELECT 0 AS k, []::BIGINT[] AS g UNION ALL SELECT k + 1, list_append(g, j) FROM par, range(0, 10) r(j) WHERE k < (SELECT count(*) FROM it) AND j <= coalesce(list_max(g) + 1, 0)), "
    "prs AS (SELECT p.i AS i, r.i AS j, coalesce(n, 0) AS n, m FROM it p JOIN it r ON p.i < r.i LEFT JOIN vot ON a = p.tab AND b = r.tab, mem), "
    "co AS (SELECT g, sum(CASE WHEN g[i] = g[j] THEN m - n ELSE n END)::INT AS total FROM par, prs WHERE k = (SELECT count(*) FROM it) GROUP BY g), "
    "best AS (SELECT g, total FROM co WHERE total = (SELECT min(total) FROM co)), lb AS (SELECT g, p.tab, min(r.tab) AS cluster FROM best, it p, it r WHERE g[p.i] = g[r.i] GROUP BY ALL), "
    "one AS (SELECT g FROM lb GROUP BY g ORDER BY list(cluster ORDER BY tab) LIMIT 1)"
)


@query("a03_exhaustive_search", f"{_ALL_PARTITIONS} SELECT (SELECT min(total) FROM best) AS total, (SELECT count(*)::INT FROM best) AS solutions, tab, cluster FROM lb JOIN one USING (g)")
def exhaustive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The partitions of the star's tables that differ least from the clusterers; of several, the first by its tables' clusters."""
    total, found = ensemble.best_partition(content(spark, sf_dir))
    first = min(found, key=lambda x: [x[t] for t in sorted(x)])
    return spark.createDataFrame([(total, len(found), t, c) for t, c in first.items()], "total int, solutions int, tab string, cluster string")


add("a04_worked_meta", lambda s, d: labels_of(s, ensemble.meta_cluster(content(s, d)).labels), f"WITH RECURSIVE {CONTENT}, {q.meta()} SELECT tab, cluster FROM meta")
for _l in ("complete", "average"):
    add(f"a05_worked_meta_{_l}", lambda s, d, x=_l: labels_of(s, ensemble.meta_cluster(content(s, d), linkage=x).labels), f"WITH RECURSIVE {CONTENT}, {q.meta(linkage=_l)} SELECT tab, cluster FROM meta")
add("a04_meta_over_the_eight", lambda s, d: labels_of(s, ensemble.meta_cluster(discover.shared_base(s, d, "cat_all")[1]).labels))


@query("a06_majority_threshold", f"WITH RECURSIVE {LAB}, {VOTES}, {q.INVOICE_VERTICES}, edg AS (SELECT a AS u, b AS v FROM vot, mem WHERE n / m > 0.5), {q.component_ctes()} SELECT * FROM comp")
def majority(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ensemble.majority_aggregate(invoice.vertices_frame(spark), invoice.labels_frame(spark))


add("a06_majority_average", lambda s, d: labels_of(s, ensemble.majority_average(content(s, d))), f"WITH RECURSIVE {CONTENT}, {q.meta(linkage='average')} SELECT tab, cluster FROM mrg WHERE step = (SELECT max(step) FROM mrg WHERE step < coalesce((SELECT min(step) FROM mrg WHERE level <= 0.5 + 1e-12), 1e9))")
add("a07_best_input", lambda s, d: ensemble.best_input(invoice.labels_frame(s)), f"WITH {LAB}, {_DIS}, di AS (SELECT x, y, count(*) FILTER (WHERE {_SAME.format(k='x')} <> {_SAME.format(k='y')}) AS d FROM pr GROUP BY x, y) SELECT clusterer, sum(d)::BIGINT AS total FROM (SELECT x AS clusterer, d FROM di UNION ALL SELECT y, d FROM di) GROUP BY clusterer")


def _nodes() -> list[ensemble.Node]:
    return [ensemble.Node(n, k, r) for n, r, k, _ in invoice.CLUSTERERS]


add(
    "a08_similarity_levels", lambda s, d: s.createDataFrame([(a.name, b.name, ensemble.similarity_level(a, b)) for a, b in combinations(_nodes(), 2)], "x string, y string, level int"),
    f"WITH {q.values('n', 'name, representation, kind', [x[:3] for x in invoice.CLUSTERERS])}, o AS (SELECT *, row_number() OVER () AS i FROM n) SELECT p.name AS x, r.name AS y, CASE WHEN p.representation = r.representation THEN 1 WHEN p.kind = r.kind THEN 2 ELSE 3 END AS level FROM o p JOIN o r ON p.i < r.i",
)
_TREE = [("meta_all", None, 0), *[(f"meta_{r}", "meta_all", 1) for r in ("names", "values", "references")], *[(n, f"meta_{r}", 2) for n, r, _, _ in invoice.CLUSTERERS]]
_as_rows = lambda rows: "SELECT * FROM (VALUES " + ", ".join("(" + ", ".join(map(q.lit, r)) + ")" for r in rows) + ") AS x(node, parent, level)"
add("a09_aggregation_tree", lambda s, d: s.createDataFrame([r[:3] for r in ensemble.tree_rows(ensemble.build_tree(_nodes()))], "node string, parent string, level int"), _as_rows(_TREE))
add("a10_flat_tree", lambda s, d: s.createDataFrame([r[:3] for r in ensemble.tree_rows(ensemble.flat_tree(_nodes()))], "node string, parent string, level int"), _as_rows([("meta_flat", None, 0), *[(n, "meta_flat", 1) for n, *_ in invoice.CLUSTERERS]]))
add("a11_tree_levels", lambda s, d: s.createDataFrame([("flat", ensemble.tree_level(ensemble.flat_tree(_nodes()))), ("built", ensemble.tree_level(ensemble.build_tree(_nodes())))], "tree string, level int"), "SELECT * FROM (VALUES ('flat', 1), ('built', 2)) AS x(tree, level)")


def results(spark: SparkSession, sf_dir: str, which: str = "cat_all", **kwargs) -> discover.Discovery:
    model, base = discover.shared_base(spark, sf_dir, which)
    return discover.discover(model, base=base, **kwargs)


add("a12_two_levels", lambda s, d: results(s, d, boosted=False).frame())
add("a13_majority_pairs", lambda s, d: ensemble.majority_pairs(invoice.labels_frame(s)), f"WITH {LAB}, {VOTES} SELECT a, b FROM vot, mem WHERE n > m / 2")
_PSI = f"WITH {LAB}, {VOTES}, sol AS (SELECT a, b FROM vot, mem WHERE n > m / 2), ps AS (SELECT clusterer, count(*) FILTER (WHERE p.cluster = r.cluster) AS found FROM sol JOIN lab p ON p.tab = a JOIN lab r USING (clusterer) WHERE r.tab = b GROUP BY clusterer)"
add("a14_recall_ranks", lambda s, d: rounded(ensemble.rank_inputs(invoice.labels_frame(s)), "psi"), f"{_PSI} SELECT clusterer, found, round(found / (SELECT count(*)::DOUBLE FROM sol), 6) AS psi, row_number() OVER (ORDER BY found DESC, clusterer) AS place FROM ps")
add("a14_worked_recall", lambda s, d: ensemble.rank_inputs(invoice.labels_frame(s)).select("clusterer", F.round("psi", 2).alias("psi"), "place"), "SELECT * FROM (VALUES ('B2', 1.0::DOUBLE, 1), ('B1', 0.8::DOUBLE, 2), ('B3', 0.7::DOUBLE, 3)) AS x(clusterer, psi, place)")
add(
    "a15_correlations", lambda s, d: rounded(ensemble.vote_correlation(invoice.labels_frame(s)), "rho"),
    f"WITH {LAB}, {_DIS}, c AS (SELECT x, y, {_SAME.format(k='x')}::INT AS vx, {_SAME.format(k='y')}::INT AS vy FROM pr) SELECT x, y, round(corr(vx, vy), 6) AS rho FROM c GROUP BY x, y",
)
add("a15_worked_correlations", lambda s, d: ensemble.vote_correlation(invoice.labels_frame(s)).select("x", "y", F.round("rho", 2).alias("rho")), "SELECT * FROM (VALUES ('B1', 'B2', 0.86::DOUBLE), ('B1', 'B3', 0.46::DOUBLE), ('B2', 'B3', 0.64::DOUBLE)) AS x(x, y, rho)")


def _weights(spark: SparkSession, w: dict[str, float]) -> DataFrame:
    return spark.createDataFrame(sorted(w.items()), "clusterer string, weight double")


for _k in ("candidates", "boosted"):
    add(f"a16_worked_boosting_{_k}", lambda s, d, x=_k: _weights(s, ensemble.boost(invoice.labelled(), k_limits=x)), "SELECT * FROM (VALUES ('B1', 1.0::DOUBLE), ('B2', 2.0::DOUBLE), ('B3', 1.0::DOUBLE)) AS x(clusterer, weight)")
add("a16_boosting_of_the_eight", lambda s, d: _weights(s, ensemble.boost(discover.shared_base(s, d, "cat_all")[1])))
add("a17_worked_weighted_meta", lambda s, d: (lambda r: represent.labels_frame(s, r.labels).withColumn("quality", F.lit(round(r.quality, 4))))(ensemble.meta_cluster(invoice.labelled(), ensemble.boost(invoice.labelled()))), f"SELECT *, 0.8472::DOUBLE AS quality FROM ({q.expected_labels('Meta')})")
add("a18_boosted_two_levels", lambda s, d: results(s, d).topics())
add("a18_boosted_masked", lambda s, d: (lambda x: discover.discover(x[0], base=x[1]).topics())(discover.shared_base(s, d, "cat_all", True)))


# the same on the given tables, from three labellings that follow from their schemas

_COLUMN_LABELS = "lab AS (SELECT 'class' AS clusterer, tab, min(family) AS cluster FROM sch GROUP BY tab UNION ALL SELECT 'initial', tab, tab[1] FROM (SELECT DISTINCT tab FROM sch) UNION ALL SELECT 'width', tab, CASE WHEN count(*) > 4 THEN 'wide' ELSE 'narrow' END FROM sch GROUP BY tab)"
_SCHEMA_LABELS = f"{q.schema(GIVEN)}, {_COLUMN_LABELS}"


def labels_of_columns(rows: DataFrame) -> DataFrame:
    """clusterer, tab, cluster: by the least column class, the first letter, and the number of columns."""
    one = rows.groupBy("tab").agg(F.min("family").alias("cluster")).select(F.lit("class").alias("clusterer"), "tab", "cluster")
    two = rows.select("tab").distinct().select(F.lit("initial"), "tab", F.substring("tab", 1, 1))
    return one.union(two).union(rows.groupBy("tab").agg(F.when(F.count("*") > 4, "wide").otherwise("narrow").alias("c")).select(F.lit("width"), "tab", "c"))


def schema_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return labels_of_columns(full(spark, sf_dir).schema_rows())


def used_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same from the columns that hold a value in some row."""
    catalog, found = full(spark, sf_dir), None
    for n, df in catalog.tables.items():
        row = df.agg(*(F.count(c).alias(c) for c in df.columns)).unpivot([], df.columns, "col", "n").select(F.lit(n).alias("tab"), "col", "n")
        found = row if found is None else found.unionByName(row)
    return labels_of_columns(catalog.schema_rows().join(kept(found.where("n > 0"), "used_columns"), ["tab", "col"], "left_semi"))


def given_labels(spark: SparkSession, sf_dir: str) -> ensemble.Labelled:
    return ensemble.as_labelled(schema_labels(spark, sf_dir).collect())


_GIVEN = f"WITH RECURSIVE {_SCHEMA_LABELS}, {VOTES}"
_USED = f"WITH {q.used_columns()}, {_COLUMN_LABELS}, {VOTES}"
_GIVEN_PSI = _PSI.replace(f"WITH {LAB}, {VOTES}", _GIVEN)
_GIVEN_DIS = f"{_GIVEN}, {_DIS}, di AS (SELECT x, y, count(*) FILTER (WHERE {_SAME.format(k='x')} <> {_SAME.format(k='y')}) AS d FROM pr GROUP BY x, y)"
_GIVEN_RHO = f"{_GIVEN_PSI}, {_DIS}, co AS (SELECT x, y, corr(vx, vy) AS rho FROM (SELECT x, y, {_SAME.format(k='x')}::INT AS vx, {_SAME.format(k='y')}::INT AS vy FROM pr) GROUP BY x, y)"
#: With three inputs two are looked at: the first is chosen, the second if it is not highly correlated with it.
_GIVEN_BOOST = (
    f"{_GIVEN_RHO}, pl AS (SELECT clusterer, row_number() OVER (ORDER BY found DESC, clusterer) AS place FROM ps), two AS (SELECT abs(rho) < 0.3 AS ok FROM co WHERE (SELECT clusterer FROM pl WHERE place = 1) IN (x, y) AND (SELECT clusterer FROM pl WHERE place = 2) IN (x, y)), "
    "wei AS (SELECT clusterer, CASE WHEN place = 1 OR place = 2 AND (SELECT ok FROM two) THEN 2.0 ELSE 1.0 END::DOUBLE AS weight FROM pl)"
)
add("a01_votes_given", lambda s, d: rounded(ensemble.votes(used_labels(s, d)), "vote"), f"{_USED} SELECT a, b, round(n / m, 6) AS vote FROM vot, mem")
add("a02_disagreement_given", lambda s, d: ensemble.disagreement(used_labels(s, d)), f"{_GIVEN_DIS.replace(_GIVEN, _USED)} SELECT x, y, d FROM di")
add("a06_majority_given", lambda s, d: ensemble.majority_aggregate(full(s, d).schema_rows().select("tab").distinct(), schema_labels(s, d)), f"{_GIVEN}, {q.vertices()}, edg AS (SELECT a AS u, b AS v FROM vot, mem WHERE n / m > 0.5), {q.component_ctes()} SELECT * FROM comp")
add("a07_best_input_given", lambda s, d: ensemble.best_input(schema_labels(s, d)), f"{_GIVEN_DIS} SELECT clusterer, sum(d)::BIGINT AS total FROM (SELECT x AS clusterer, d FROM di UNION ALL SELECT y, d FROM di) GROUP BY clusterer")
add("a13_majority_pairs_given", lambda s, d: ensemble.majority_pairs(schema_labels(s, d)), f"{_GIVEN} SELECT a, b FROM vot, mem WHERE n > m / 2")
add("a14_recall_ranks_given", lambda s, d: rounded(ensemble.rank_inputs(schema_labels(s, d)), "psi"), f"{_GIVEN_PSI} SELECT clusterer, found, round(found / (SELECT count(*)::DOUBLE FROM sol), 6) AS psi, row_number() OVER (ORDER BY found DESC, clusterer) AS place FROM ps")
add("a15_correlations_given", lambda s, d: rounded(ensemble.vote_correlation(schema_labels(s, d)), "rho"), f"{_GIVEN_RHO} SELECT x, y, round(rho, 6) AS rho FROM co")
add("a16_boosting_given", lambda s, d: _weights(s, ensemble.boost(given_labels(s, d))), f"{_GIVEN_BOOST} SELECT clusterer, weight FROM wei")
add(
    "a17_weighted_votes_given", lambda s, d: rounded(ensemble.votes(schema_labels(s, d), _weights(s, ensemble.boost(given_labels(s, d)))), "vote"),
    f"{_GIVEN_BOOST} SELECT x.tab AS a, y.tab AS b, round(sum(weight) / (SELECT sum(weight) FROM wei), 6) AS vote FROM lab x JOIN lab y ON x.clusterer = y.clusterer AND x.cluster = y.cluster AND x.tab < y.tab JOIN wei ON wei.clusterer = x.clusterer GROUP BY ALL",
)
