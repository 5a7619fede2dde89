"""Queries of representatives (T), matching (X), measures (E), softer topics (F) and the experiments (W)."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import invoice
from ..functions.gold import gold_frame
from ..operators import components, profile, represent, topics
from ..plans import discover, experiments
from ..sources.catalog import GIVEN, STAR, abbreviated, abbreviations, derived
from . import sqltext as q
from .clusters import LAB, results, star_edges
from .model import full, rounded
from .registry import add, query

_STAR = f"WITH RECURSIVE {q.graph(STAR)}, {q.vertices(STAR)}, {q.PATHS} "
_INV = f"WITH RECURSIVE {q.INVOICE_EDGES}, {q.INVOICE_VERTICES}, {q.PATHS} "
add("t01_centrality", lambda s, d: rounded(components.betweenness(*star_edges(s, d))[1], "score"), _STAR + q.ON_ITEMS)
add("t01_centrality_by_joins", lambda s, d: rounded(components.betweenness_by_joins(*star_edges(s, d))[1], "score"), _STAR + q.ON_ITEMS)
add("t01_worked_centrality", lambda s, d: rounded(components.betweenness(invoice.vertices_frame(s), invoice.edges_frame(s))[1], "score"), _INV + q.ON_ITEMS)


def meta_labels(spark: SparkSession) -> DataFrame:
    return invoice.labels_frame(spark, ("Meta",)).select("tab", "cluster")


_METAL = q.invoice_labels(("Meta",))
_GOLDLAB = "SELECT u, v, p.topic AS cluster FROM edg JOIN gold p ON p.tab = u JOIN gold r ON r.tab = v WHERE p.topic = r.topic"
add("t02_induced_graphs", lambda s, d: topics.induced(star_edges(s, d)[1], gold_frame(s, "fine6", list(STAR)).withColumnRenamed("topic", "cluster")), f"WITH {q.graph(STAR)}, {q.gold('fine6', STAR)} {_GOLDLAB}")
add("t02_worked_induced", lambda s, d: topics.induced(invoice.edges_frame(s), meta_labels(s)), f"WITH {q.INVOICE_EDGES}, {_METAL} SELECT p.cluster, u, v FROM edg JOIN lab p ON p.tab = u JOIN lab r ON r.tab = v WHERE p.cluster = r.cluster")


@query("t03_worked_representatives", "SELECT * FROM (VALUES ('Invoice'), ('ProductCategory')) AS x(tab)")
def worked_representatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First tables of the topics of more than two tables (two tables tie)."""
    whole = components.betweenness(invoice.vertices_frame(spark), invoice.edges_frame(spark))[1]
    found = topics.representatives(meta_labels(spark), invoice.edges_frame(spark), 1, whole)
    return found.where("cluster <> 'Shipment'").select("tab")


def _by_gold(spark: SparkSession, name: str = "coarse3", tables=STAR) -> DataFrame:
    return gold_frame(spark, name, list(tables)).withColumnRenamed("topic", "cluster")


add(
    "t03_representatives", lambda s, d: rounded(topics.representatives(_by_gold(s), star_edges(s, d)[1], 3), "score"),
    f"{_STAR}, sco AS ({q.ON_ITEMS}), deg AS (SELECT tab, count(*) AS degree FROM (SELECT u AS tab FROM edg UNION ALL SELECT v FROM edg) GROUP BY tab) "
    "SELECT 'sales' AS cluster, tab, score, place FROM (SELECT tab, score, row_number() OVER (ORDER BY score DESC, coalesce(degree, 0) DESC, tab) AS place FROM sco LEFT JOIN deg USING (tab)) WHERE place <= 3",
)
add("t04_topic_names", lambda s, d: topics.label_topics(_by_gold(s), star_edges(s, d)[1]), f"WITH {q.vertices(STAR)} SELECT tab, 'lineitem' AS topic FROM vtx")


@query(
    "t05_summary_importance",
    f"WITH {q.graph(STAR)}, l AS (SELECT tab, count(*) AS links FROM (SELECT u AS tab FROM edg UNION ALL SELECT v FROM edg) GROUP BY tab), c AS (SELECT tab, count(*) AS cols FROM sch GROUP BY tab), z AS (SELECT tab, sum(size) AS vs FROM siz GROUP BY tab), "
    "j AS (SELECT tab, coalesce(links, 0) AS links, cols, vs FROM c JOIN z USING (tab) LEFT JOIN l USING (tab)) SELECT tab, links, round(links::DOUBLE / (SELECT max(links) FROM j) + cols::DOUBLE / (SELECT max(cols) FROM j) + vs::DOUBLE / (SELECT max(vs) FROM j), 6) AS importance FROM j",
)
def importance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(topics.summary_importance(full(spark, sf_dir, STAR), star_edges(spark, sf_dir)[1]).select("tab", "links", "importance"), "importance")


# ---------------------------------------------------------------- matching


@query("x01_all_comparisons", f"WITH {q.schema(GIVEN)} SELECT count(*) * count(*) AS comparisons FROM sch")
def all_comparisons(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topics.match_all(full(spark, sf_dir), derived(spark, sf_dir, "cat_abbrev")).agg(F.count("*").alias("comparisons"))


add("x01_worked_comparisons", lambda s, d: s.createDataFrame([topics.comparisons(200, 300, 10, 20, 30)], "all_columns int, topics int"), "SELECT 6000000 AS all_columns, 600 AS topics")


def _two(spark: SparkSession, sf_dir: str):
    left, right = full(spark, sf_dir), derived(spark, sf_dir, "cat_abbrev")
    gold = gold_frame(spark, "fine6").withColumnRenamed("topic", "cluster")
    other = spark.createDataFrame([(abbreviated(r["tab"]), r["cluster"]) for r in gold.collect()], "tab string, cluster string")
    return left, right, gold, other


add("x02_topic_documents", lambda s, d: topics.tokens_of_topics(full(s, d), gold_frame(s, "fine6").withColumnRenamed("topic", "cluster")), f"WITH {q.tokens()}, {q.gold('fine6')} SELECT topic AS tab, token, sum(tf)::BIGINT AS tf FROM tf JOIN gold USING (tab) GROUP BY ALL")


def _renamed(sql: str, k: int) -> str:
    """The CTEs of one schema's names, numbered."""
    return re.sub(r"\b(sch|pre|plain|tok|tf)\b", rf"\g<1>{k}", sql)


def _abbreviated_schema() -> dict[str, tuple[tuple[str, str], ...]]:
    out = {}
    for t in GIVEN:
        short = abbreviations([c for c, _ in q.SCHEMA[t]])
        out[abbreviated(t)] = tuple((short[c], k) for c, k in q.SCHEMA[t])
    return out


def _two_schemas() -> str:
    """CTEs plain1, plain2 (tab, col, family, plain), tf1, tf2, and the experts' topics g1, g2 of both schemas."""
    from ..functions.gold import expert

    other = _abbreviated_schema()
    second = q.values("sch", "tab, col, family", [(t, c, k) for t, cols in other.items() for c, k in cols])
    left, right = q.tokens(), q.tokens().replace(q.schema(GIVEN), second)
    rows = sorted(expert("fine6").items())
    return f"{_renamed(left, 1)}, {_renamed(right, 2)}, {q.values('g1', 'tab, topic', rows)}, {q.values('g2', 'tab, topic', [(abbreviated(t), k) for t, k in rows])}"


_MATCHED = (
    f"{_two_schemas()}, tf AS (SELECT '1 ' || topic AS tab, token1 AS token, sum(tf1)::BIGINT AS tf FROM (SELECT tab, token AS token1, tf1 FROM tf1) JOIN g1 USING (tab) GROUP BY ALL UNION ALL SELECT '2 ' || topic, token2, sum(tf2)::BIGINT FROM (SELECT tab, token AS token2, tf2 FROM tf2) JOIN g2 USING (tab) GROUP BY ALL), "
    f"{q.weights('log_tf')}, {q.similarity()}, mat AS (SELECT a[3:] AS x, b[3:] AS y, sim FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY round(sim, 9) DESC, b) AS p FROM sim WHERE a[1] = '1' AND b[1] = '2') WHERE p = 1)"
)
_GRAMS = "list_distinct(list_transform(range(1, length({0}) + 2), lambda i: substring('  ' || {0} || ' ', i, 3)))"
_COMPARED = (
    f"x1 AS (SELECT tab AS t1, col AS c1, topic AS x, {_GRAMS.format('plain1')} AS gx FROM plain1 JOIN g1 USING (tab)), x2 AS (SELECT tab AS t2, col AS c2, topic AS y, {_GRAMS.format('plain2')} AS gy FROM plain2 JOIN g2 USING (tab)), "
    "cmp AS (SELECT t1, c1, t2, c2, x, y, len(list_intersect(gx, gy))::DOUBLE / len(list_distinct(list_concat(gx, gy))) AS score FROM x1, x2), "
    "byt AS (SELECT cmp.* FROM cmp JOIN mat USING (x, y)), "
    "bst AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY m, t1, c1 ORDER BY round(score, 9) DESC, t2, c2) AS p FROM (SELECT 'all_to_all' AS m, * FROM cmp UNION ALL SELECT 'by_topic', * FROM byt) WHERE score > 0) WHERE p = 1)"
)
_TRUE = q.values("tru", "t1, c1, t2, c2", [(t, c, abbreviated(t), abbreviations([x for x, _ in q.SCHEMA[t]])[c]) for t in GIVEN for c, _ in q.SCHEMA[t]])


@query("x02_matched_topics", f"WITH {_MATCHED} SELECT x, y, round(sim, 6) AS sim FROM mat")
def matched_topics(spark: SparkSession, sf_dir: str) -> DataFrame:
    left, right, gold, other = _two(spark, sf_dir)
    return rounded(topics.match_topics(topics.tokens_of_topics(left, gold), topics.tokens_of_topics(right, other)), "sim")


@query("x03_match_by_topic", f"WITH {_MATCHED}, {_COMPARED} SELECT t1, c1, t2, c2, round(score, 6) AS score FROM bst WHERE m = 'by_topic'")
def by_topic(spark: SparkSession, sf_dir: str) -> DataFrame:
    left, right, gold, other = _two(spark, sf_dir)
    matched = topics.match_topics(topics.tokens_of_topics(left, gold), topics.tokens_of_topics(right, other))
    return rounded(topics.best_matches(topics.match_by_topic(left, right, gold, other, matched)), "score")


@query("x03_comparisons_by_topic", f"WITH {q.schema(GIVEN)}, {q.gold('fine6')} SELECT sum(n * n)::BIGINT AS comparisons FROM (SELECT topic, count(*) AS n FROM sch JOIN gold USING (tab) GROUP BY topic)")
def comparisons_by_topic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Comparisons when each topic is matched with its namesake."""
    left, right, gold, other = _two(spark, sf_dir)
    same = gold.select(F.col("cluster").alias("x"), F.col("cluster").alias("y")).distinct()
    return topics.match_by_topic(left, right, gold, other, same).agg(F.count("*").alias("comparisons"))


@query(
    "x04_matching_report",
    f"WITH {_MATCHED}, {_COMPARED}, {_TRUE}, n AS (SELECT 'all_to_all' AS method, count(*) AS comparisons FROM cmp UNION ALL SELECT 'by_topic', count(*) FROM byt), "
    "h AS (SELECT m AS method, count(*) AS proposed, count(tru.t1) AS right_ FROM bst LEFT JOIN tru USING (t1, c1, t2, c2) GROUP BY m) "
    'SELECT comparisons, proposed, right_ AS "right", round(right_::DOUBLE / proposed, 6) AS precision, round(right_::DOUBLE / (SELECT count(*) FROM tru), 6) AS recall, method FROM n JOIN h USING (method)',
)
def matching_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    left, right, gold, other = _two(spark, sf_dir)
    truth = experiments.abbreviated_truth(spark, left)
    matched = topics.match_topics(topics.tokens_of_topics(left, gold), topics.tokens_of_topics(right, other))
    one = topics.matching_report(topics.match_all(left, right), truth).withColumn("method", F.lit("all_to_all"))
    two = topics.matching_report(topics.match_by_topic(left, right, gold, other, matched), truth).withColumn("method", F.lit("by_topic"))
    return rounded(one.unionByName(two), "precision", "recall")


# ---------------------------------------------------------------- measures

_GOLD_INV = q.values("gold", "tab, topic", list(invoice.labelled(("Meta",))["Meta"].items()))


def _inv_gold(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(invoice.labelled(("Meta",))["Meta"].items()), "tab string, topic string")


add("e01_pair_scores", lambda s, d: rounded(topics.pair_scores(invoice.labels_frame(s), _inv_gold(s)), "precision", "recall", "f1"), f"WITH {LAB}, {_GOLD_INV}, {q.SCORES} SELECT * FROM scores")
_KLASS = f"{q.schema(GIVEN)}, lab AS (SELECT 'least_class' AS clusterer, tab, min(family) AS cluster FROM sch GROUP BY tab UNION ALL SELECT 'initial', tab, tab[1] FROM (SELECT DISTINCT tab FROM sch))"


def simple_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two labellings that follow from the schema: the least column class, and the first letter."""
    rows = full(spark, sf_dir).schema_rows()
    one = rows.groupBy("tab").agg(F.min("family").alias("cluster")).select(F.lit("least_class").alias("clusterer"), "tab", "cluster")
    return one.union(rows.select("tab").distinct().select(F.lit("initial"), "tab", F.substring("tab", 1, 1)))


for _g in ("fine6", "coarse3"):
    add(f"e01_scores_{_g}", lambda s, d, g=_g: rounded(topics.pair_scores(simple_labels(s, d), gold_frame(s, g)), "precision", "recall", "f1"), f"WITH {_KLASS}, {q.gold(_g)}, {q.SCORES} SELECT * FROM scores")
add("e02_topic_counts", lambda s, d: topics.topic_counts(simple_labels(s, d)), f"WITH {_KLASS} SELECT clusterer, count(*) AS topics, count(*) FILTER (WHERE n >= 2) AS topics_of_two FROM (SELECT clusterer, cluster, count(*) AS n FROM lab GROUP BY ALL) GROUP BY clusterer")
for _m in ("any", "majority"):
    add(
        f"e03_experts_{_m}", lambda s, d, m=_m: rounded(topics.expert_scores(simple_labels(s, d), gold_frame(s, "fine6").withColumn("expert", F.lit("fine6")).unionByName(gold_frame(s, "coarse3").withColumn("expert", F.lit("coarse3"))), m), "precision", "recall", "f1"),
        f"WITH {_KLASS}, {q.gold('fine6')}, {q.gold('coarse3').replace('gold(', 'gold2(')}, ex AS (SELECT 'f' AS expert, * FROM gold UNION ALL SELECT 'c', * FROM gold2), "
        f"rt AS (SELECT x.tab AS a, y.tab AS b FROM ex x JOIN ex y ON x.expert = y.expert AND x.topic = y.topic AND x.tab < y.tab GROUP BY ALL HAVING count(DISTINCT x.expert) > {0 if _m == 'any' else 1}), "
        "mp AS (SELECT x.clusterer, x.tab AS a, y.tab AS b FROM lab x JOIN lab y ON x.clusterer = y.clusterer AND x.cluster = y.cluster AND x.tab < y.tab), "
        "c AS (SELECT clusterer, count(*) AS found, count(*) FILTER (WHERE EXISTS (SELECT 1 FROM rt WHERE rt.a = mp.a AND rt.b = mp.b)) AS both_ FROM mp GROUP BY clusterer), g AS (SELECT count(*) AS gold_ FROM rt), "
        "s AS (SELECT clusterer, both_, found, gold_, both_::DOUBLE / found AS p, both_::DOUBLE / gold_ AS r FROM c, g) SELECT clusterer, both_ AS both, found, gold_ AS gold, round(p, 6) AS precision, round(r, 6) AS recall, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END, 6) AS f1 FROM s",
    )


def _soft(spark: SparkSession) -> DataFrame:
    return topics.soften(meta_labels(spark), invoice.labels_frame(spark))


_SOFT = (
    f"WITH {LAB}, {_METAL.replace('lab(', 'res(')}, vo AS (SELECT x.tab AS t, y.tab AS o, count(*) / 3.0::DOUBLE AS vote FROM lab x JOIN lab y ON x.clusterer = y.clusterer AND x.cluster = y.cluster AND x.tab <> y.tab GROUP BY ALL), "
    "sf AS (SELECT i.tab, c.cluster, CASE WHEN count(r.tab) > 0 THEN coalesce(sum(vote), 0) / count(r.tab) ELSE 1 END AS degree FROM (SELECT DISTINCT tab FROM res) i CROSS JOIN (SELECT DISTINCT cluster FROM res) c "
    "LEFT JOIN res r ON r.cluster = c.cluster AND r.tab <> i.tab LEFT JOIN vo ON vo.t = i.tab AND vo.o = r.tab GROUP BY ALL) "
)
add("f01_soft_topics", lambda s, d: rounded(_soft(s), "degree"), _SOFT + "SELECT tab, cluster, round(degree, 6) AS degree FROM sf WHERE degree > 0")
for _k in (1, 2):
    add(
        f"e04_soft_scores_top{_k}", lambda s, d, k=_k: rounded(topics.soft_scores(_soft(s), _inv_gold(s), k), "share"),
        _SOFT + f", {_GOLD_INV}, rk AS (SELECT tab, cluster, row_number() OVER (PARTITION BY tab ORDER BY round(degree, 9) DESC, cluster) AS p FROM sf WHERE degree > 0), "
        "nm AS (SELECT cluster, topic AS named FROM (SELECT cluster, topic, row_number() OVER (PARTITION BY cluster ORDER BY count(*) DESC, topic) AS k FROM rk JOIN gold USING (tab) WHERE p = 1 GROUP BY cluster, topic) WHERE k = 1), "
        f"ht AS (SELECT DISTINCT tab FROM rk JOIN nm USING (cluster) JOIN gold USING (tab) WHERE p <= {_k} AND named = topic) SELECT count(ht.tab) AS hits, count(*) AS n, round(count(ht.tab)::DOUBLE / count(*), 6) AS share FROM gold LEFT JOIN ht USING (tab)",
    )
add(
    "e05_gain_in_points", lambda s, d: rounded(topics.compare_runs(topics.pair_scores(invoice.labels_frame(s), _inv_gold(s)), "B2", "B3"), "points"),
    f"WITH {LAB}, {_GOLD_INV}, {q.SCORES}, lo AS (UNPIVOT (SELECT clusterer, p AS precision, r AS recall, 2 * p * r / (p + r) AS f1 FROM sc) ON precision, recall, f1 INTO NAME measure VALUE value) SELECT measure, round(100 * (max(value) FILTER (WHERE clusterer = 'B2') - max(value) FILTER (WHERE clusterer = 'B3')), 6) AS points FROM lo GROUP BY measure",
)


def _database_sql() -> str:
    rows = " + ".join(f"(SELECT count(*) FROM {t})" for t in GIVEN)
    return f"WITH {q.schema(GIVEN)} SELECT count(DISTINCT tab) AS n_tables, {rows} AS n_rows, count(*) AS n_columns, count(*) FILTER (WHERE family IN ('integer', 'decimal')) AS numerical, count(*) FILTER (WHERE family = 'textual') AS textual, count(*) FILTER (WHERE family = 'date') AS date_time, count(*) FILTER (WHERE family IN ('boolean', 'unsupported')) AS other FROM sch"


add("e06_database_profile", lambda s, d: profile.database_profile(profile.profile_columns(full(s, d))), _database_sql())


@query("e07_run_costs")
def run_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds by representation, pairs compared, and versions scored of one full discovery."""
    model = discover.Model(derived(spark, sf_dir, "cat_core"))
    discover.run_clusterers(model)
    rows = [(k, float(v)) for k, v in model.stats.seconds.items()] + [("rows", float(model.stats.rows)), ("comparisons", float(model.stats.comparisons)), ("versions", float(model.stats.rounds))]
    return spark.createDataFrame(rows, "counter string, value double")


@query("e07_rows_scanned", f"SELECT ({' + '.join(f'(SELECT count(*) FROM {t})' for t in STAR)})::BIGINT AS rows_scanned")
def rows_scanned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of tables that all eight base clusterers together scan: each table's rows once."""
    model = discover.Model(derived(spark, sf_dir, "cat_core"))
    discover.run_clusterers(model)
    return spark.createDataFrame([(model.stats.rows,)], "rows_scanned long")


add(
    "e08_adjusted_rand_and_information", lambda s, d: rounded(topics.partition_scores(simple_labels(s, d), gold_frame(s, "fine6")), "rand", "nmi"),
    f"WITH {_KLASS}, {q.gold('fine6')}, {q.SCORES}, nn AS (SELECT clusterer, count(*)::DOUBLE AS n FROM j GROUP BY clusterer), ce AS (SELECT clusterer, cluster, topic, count(*)::DOUBLE AS c FROM j GROUP BY ALL), a AS (SELECT clusterer, cluster, count(*)::DOUBLE AS c FROM j GROUP BY ALL), b AS (SELECT clusterer, topic, count(*)::DOUBLE AS c FROM j GROUP BY ALL), "
    "ha AS (SELECT clusterer, sum(-c / n * ln(c / n)) AS h FROM a JOIN nn USING (clusterer) GROUP BY clusterer), hb AS (SELECT clusterer, sum(-c / n * ln(c / n)) AS h FROM b JOIN nn USING (clusterer) GROUP BY clusterer), "
    "mi AS (SELECT ce.clusterer, sum(ce.c / n * ln(ce.c * n / (a.c * b.c))) AS m FROM ce JOIN a ON a.clusterer = ce.clusterer AND a.cluster = ce.cluster JOIN b ON b.clusterer = ce.clusterer AND b.topic = ce.topic JOIN nn ON nn.clusterer = ce.clusterer GROUP BY ce.clusterer) "
    "SELECT clusterer, round((both_ - found * gold_ / (n * (n - 1) / 2)) / ((found + gold_) / 2 - found * gold_ / (n * (n - 1) / 2)), 6) AS rand, round(2 * m / (ha.h + hb.h), 6) AS nmi FROM sc JOIN nn USING (clusterer) JOIN ha USING (clusterer) JOIN hb USING (clusterer) JOIN mi USING (clusterer)",
)


@query("f02_finer_topics")
def finer(spark: SparkSession, sf_dir: str) -> DataFrame:
    model, base = discover.shared_base(spark, sf_dir, "cat_all")
    return topics.refine_topics(spark, discover.discover(model, base=base).labels, model.pairs("names"))


add("f03_reference_tables", lambda s, d: topics.reference_tables(star_edges(s, d)[1], _by_gold(s, "fine6")), f"WITH {q.graph(STAR)}, {q.gold('fine6', STAR)}, n AS (SELECT u AS tab, v AS o FROM edg UNION ALL SELECT v, u FROM edg) SELECT n.tab, count(DISTINCT topic) AS topics FROM n JOIN gold ON gold.tab = n.o GROUP BY n.tab HAVING count(DISTINCT topic) >= 2")

# ---------------------------------------------------------------- experiments



@query(
    "w01_database_characteristics",
    "SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{c}' AS catalog, {len(ts)} AS n_tables, ({' + '.join(f'(SELECT count(*) FROM {t})' for t in ts)})::BIGINT AS n_rows, " + ", ".join(f"{sum(k in ks for t in ts for _, k in q.SCHEMA[t])} AS {n}" for n, ks in (("n_columns", (q.I, q.D, q.X, q.T, q.U)), ("numerical", (q.I, q.D)), ("textual", (q.X,)), ("date_time", (q.T,)), ("other", (q.U,)))) for c, ts in (("cat_core", STAR), ("cat_all", GIVEN))) + ")",
)
def characteristics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stand-in databases side by side."""
    parts = [profile.database_profile(profile.profile_columns(derived(spark, sf_dir, c))).withColumn("catalog", F.lit(c)) for c in ("cat_core", "cat_all")]
    out = parts[0].unionByName(parts[1])
    return out.select("catalog", *[F.col(c).cast("int" if c != "n_rows" else "long").alias(c) for c in ("n_tables", "n_rows", "n_columns", "numerical", "textual", "date_time", "other")])


CATALOGS = ("cat_core", "cat_all", "cat_split")
for _c in CATALOGS:
    add(f"w02_accuracy_{_c}", lambda s, d, c=_c: rounded(experiments.accuracy(s, d, c), "precision", "recall", "f1"))
    add(f"w03_linkage_tendency_{_c}", lambda s, d, c=_c: experiments.linkage_tendency(s, d, c))
    add(f"w06_flat_metas_{_c}", lambda s, d, c=_c: rounded(experiments.accuracy(s, d, c).where("clusterer like 'meta_%' or clusterer = 'flat'"), "precision", "recall", "f1"))
    for _n, _one, _other in (("w07_two_level_over_flat", "two_level", "flat"), ("w08_boosted_over_two_level", "boosted", "two_level")):
        add(f"{_n}_{_c}", lambda s, d, a=_one, b=_other, c=_c: rounded(experiments.gains(s, d, c, a, b), "points"))
    add(f"w09_topic_counts_{_c}", lambda s, d, c=_c: topics.topic_counts(experiments.systems(s, d, c).unionByName(experiments.gold_of(s, c).select(F.lit("gold").alias("clusterer"), "tab", F.col("topic").alias("cluster")))))
add("w02_accuracy_cat_all_coarse", lambda s, d: rounded(experiments.accuracy(s, d, "cat_all", "coarse3"), "precision", "recall", "f1"))
add("w04_generic_names", lambda s, d: rounded(experiments.false_references(s, d), "precision", "recall"))
add("w05_audit_columns", lambda s, d: rounded(experiments.accuracy(s, d, "cat_audit"), "precision", "recall", "f1"))
add("w05_audit_columns_masked", lambda s, d: rounded(experiments.accuracy(s, d, "cat_audit", masked=True), "precision", "recall", "f1"))
add("w05_masked_cat_all", lambda s, d: rounded(experiments.accuracy(s, d, "cat_all", masked=True), "precision", "recall", "f1"))
add("w05_masked_cat_split", lambda s, d: rounded(experiments.accuracy(s, d, "cat_split", masked=True), "precision", "recall", "f1"))


@query("w10_invoice_end_to_end", "SELECT * FROM (VALUES " + ", ".join(f"({q.lit(t)}, {q.lit('Invoice' if c == 'Invoice' else 'ProductCategory' if c == 'Category' else 'Shipment')})" for t, c in invoice.labelled(("Meta",))["Meta"].items()) + ") AS x(tab, topic)")
def invoice_end_to_end(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three base clusterers, boosting, re-aggregation, representatives: each table with its topic's first table."""
    from ..operators import clustering, ensemble
    from .clusters import invoice_pairs

    pairs = invoice_pairs(spark)
    base = {"B1": clustering.agglomerate(list(invoice.TABLES), pairs, "complete").labels, "B2": clustering.agglomerate(list(invoice.TABLES), pairs, "single").labels, "B3": clustering.divide(list(invoice.TABLES), invoice.EDGES).labels}
    final = ensemble.meta_cluster(base, ensemble.boost(base)).labels
    whole = components.betweenness(invoice.vertices_frame(spark), invoice.edges_frame(spark))[1]
    return topics.label_topics(represent.labels_frame(spark, final), invoice.edges_frame(spark), whole)


add("w11_sampling_error", lambda s, d: rounded(experiments.sampled_references(s, d), "mean_error", "largest_error"))


@query("w12_cost_of_representatives", f"WITH {q.graph(STAR)}, {q.gold('fine6', STAR)}, n AS (SELECT (SELECT count(*) FROM gold) * (SELECT count(*) FROM edg) AS whole), i AS (SELECT p.topic, count(*) AS e FROM edg JOIN gold p ON p.tab = u JOIN gold r ON r.tab = v AND r.topic = p.topic GROUP BY p.topic), v AS (SELECT topic, count(*) AS k FROM gold GROUP BY topic) SELECT whole, (SELECT sum(e * k)::BIGINT FROM i JOIN v USING (topic)) AS by_topic FROM n")
def cost_of_representatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Steps of the centrality method, vertices times edges: over the whole graph, and summed over topics."""
    _, edges = star_edges(spark, sf_dir)
    gold = _by_gold(spark, "fine6")
    whole = gold.agg(F.count("*").alias("v")).crossJoin(edges.agg(F.count("*").alias("e"))).select((F.col("v") * F.col("e")).alias("whole"))
    per = topics.induced(edges, gold).groupBy("cluster").agg(F.count("*").alias("e")).join(gold.groupBy("cluster").agg(F.count("*").alias("k")), "cluster")
    return whole.crossJoin(per.agg(F.sum(F.col("e") * F.col("k")).alias("by_topic")))


add("w12_measured_cost", experiments.representative_costs)
add("w13_two_schemas", lambda s, d: rounded(experiments.discovered_matching(s, d), "precision", "recall"))
add("w14_documents_by_language", lambda s, d: rounded(experiments.document_languages(s, d), "precision", "recall", "f1"))
add("w14_embeddings_by_label", lambda s, d: rounded(experiments.embedding_labels(s, d), "precision", "recall", "f1"))


@query("w15_scale_series", f"WITH r AS (SELECT k FROM range(1, 4) AS x(k)), {q.references(STAR)} SELECT k::INT AS copies, k * (SELECT count(*) FROM ref) AS found FROM r")
def scale_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """References inside each of 1 to 3 copies of the star tables."""
    frames = []
    for k in (1, 2, 3):
        c = experiments.replicated(spark, sf_dir, k)
        inside = represent.find_references(c).where(F.substring("src_table", -2, 2) == F.substring("dst_table", -2, 2))
        frames.append(inside.agg(F.lit(k).alias("copies"), F.count("*").alias("found")))
    return frames[0].union(frames[1]).union(frames[2])


add("w15_cost_of_scale", experiments.scale_costs)


@query("o36_graph_degrees", f"WITH {q.graph(STAR)}, {q.vertices(STAR)} SELECT tab, (SELECT count(*) FROM edg WHERE u = tab OR v = tab) AS degree FROM vtx")
def graph_degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return components.degrees(*star_edges(spark, sf_dir))


add("o36_triangles", lambda s, d: components.triangles(s.createDataFrame([("a", "b"), ("b", "c"), ("a", "c"), ("c", "d"), ("b", "d")], "u string, v string")), "SELECT * FROM (VALUES ('a', 'b', 'c'), ('b', 'c', 'd')) AS x(a, b, c)")
add(
    "o36_path_counts", lambda s, d: components.path_counts(*star_edges(s, d)).where("s < t").select("s", "t", "far", "paths"),
    f"{_STAR} SELECT s, t, (min(len(path)) - 1)::INT AS far, count(*) AS paths FROM short GROUP BY ALL",
)


@query("o48_browse")
def browse(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Topics with their first tables, members and columns, through the registered views."""
    from ..plans.views import register_views

    register_views(results(spark, sf_dir))
    return spark.sql("SELECT m.topic, m.tab, count(*) AS columns, any_value(r.place) AS place FROM topic_members m JOIN topic_columns c USING (topic, tab) LEFT JOIN topic_representatives r ON r.tab = m.tab GROUP BY m.topic, m.tab")
