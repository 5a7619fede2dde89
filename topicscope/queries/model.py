"""Queries of the model builder: catalog, profile, keys, references, tokens, similarities (M)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import invoice, naming
from ..operators import profile, represent
from ..sources.catalog import GIVEN, STAR, Catalog, derived
from . import sqltext as q
from .registry import add, query


def full(spark: SparkSession, sf_dir: str, names=GIVEN) -> Catalog:
    return Catalog.from_parquet(spark, sf_dir, names)


def rounded(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.round(n, 6) for n in names})


@query("m01_catalog", f"WITH {q.schema()} SELECT tab, col, family FROM sch")
def catalog_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return full(spark, sf_dir).schema_rows().select("tab", "col", "family")


def _profile_sql() -> str:
    parts = []
    for t in GIVEN:
        for c, k in q.SCHEMA[t]:
            if k == q.U:
                parts.append(f"SELECT '{t}' AS tab, '{c}' AS col, '{k}' AS family, count(*) AS n_rows, count(*) - count({c}) AS n_nulls, CAST(NULL AS BIGINT) AS n_distinct, CAST(NULL AS VARCHAR) AS lo, CAST(NULL AS VARCHAR) AS hi, CAST(NULL AS DOUBLE) AS avg_len FROM {t}")
                continue
            v = q.canonical(c, k)
            ends = [f"CAST(CAST({f}(CAST({c} AS DOUBLE)) AS DECIMAL(38,6)) AS VARCHAR)" if k in (q.I, q.D) else q.canonical(f"{f}({c})", k) for f in ("min", "max")]
            parts.append(f"SELECT '{t}', '{c}', '{k}', count(*), count(*) - count({c}), count(DISTINCT {v}), {ends[0]}, {ends[1]}, round(avg(length({v})), 6) FROM {t}")
    return " UNION ALL ".join(sorted(parts, key=lambda x: " AS tab" not in x))


@query("m02_profile_exact", _profile_sql())
def profile_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(profile.profile_columns(full(spark, sf_dir), exact=True), "avg_len")


@query("m02_profile_approximate", f"SELECT * EXCLUDE (n_distinct), CASE WHEN family <> 'unsupported' THEN true END AS near FROM ({_profile_sql()})")
def profile_approximate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sketched profile; ``near``: whether its count of values is within 15 % (three standard errors) of the exact one."""
    c = full(spark, sf_dir)
    exact = profile.column_counts(c).select("tab", "col", F.col("n_distinct").alias("k"))
    near = F.when(F.col("family") != "unsupported", F.abs(F.col("n_distinct") - F.col("k")) <= 0.15 * F.col("k"))
    return rounded(profile.profile_columns(c).join(exact, ["tab", "col"], "left").withColumn("near", near).drop("n_distinct", "k"), "avg_len")


def _sample_sql(rank: str, k: int = 4000) -> str:
    return f"SELECT tab, col, v FROM (SELECT *, row_number() OVER (PARTITION BY tab, col ORDER BY {rank}) AS i FROM vals) WHERE i <= {k}"


add("m03_sample_coordinated", lambda s, d: profile.sample_values(full(s, d)), f"WITH {q.long_values(GIVEN)} {_sample_sql('md5(v)')}")
_OWN = "md5('11|' || tab || '|' || col || '|' || v)"
add("m03_sample_reservoir", lambda s, d: profile.sample_values(full(s, d), mode="reservoir"), f"WITH {q.long_values(GIVEN)} {_sample_sql(_OWN)}")
_CHANCE = "CAST('0x' || substring(md5('11|' || v), 1, 13) AS BIGINT)::DOUBLE / 4503599627370496.0"
add("m03_sample_bernoulli", lambda s, d: profile.sample_values(full(s, d), mode="bernoulli"), f"WITH {q.long_values(GIVEN)}, siz AS (SELECT tab, col, count(*) AS n FROM vals GROUP BY ALL) SELECT tab, col, v FROM vals JOIN siz USING (tab, col) WHERE {_CHANCE} < 4000.0 / n")


@query("m04_sketch_error", f"WITH {q.schema(STAR)} SELECT tab, col, true AS within_5_percent FROM sch")
def sketch_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether each sketched count is within 5 % of the exact one."""
    c = full(spark, sf_dir, STAR)
    sizes = profile.column_sizes(profile.value_sets(c))
    s = profile.sketch_columns(c).select("tab", "col", "cid", F.theta_sketch_estimate("sketch").alias("e"))
    return s.join(sizes, "cid").select("tab", "col", (F.abs(F.col("e") - F.col("size")) <= 0.05 * F.col("size")).alias("within_5_percent"))


@query("m05_keys", f"WITH {q.candidates(GIVEN)} SELECT tab, col FROM keyz")
def keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profile.find_keys(profile.profile_columns(full(spark, sf_dir), exact=True)).select("tab", "col")


def _composite_sql(table: str, width: int = 3) -> str:
    """Minimal sets of up to ``width`` columns without a null that tell all rows apart."""
    from itertools import combinations

    columns = [c for c, _ in q.SCHEMA[table]]
    parts = [f"SELECT {list(c)} AS key, count(DISTINCT ({', '.join(c)})) = count(*) AND count(*) > 0 AND bool_and({' AND '.join(f'{x} IS NOT NULL' for x in c)}) AS ok FROM {table}" for w in range(1, width + 1) for c in combinations(columns, w)]
    return f"WITH k AS MATERIALIZED (SELECT key FROM ({' UNION ALL '.join(parts)}) WHERE ok) SELECT array_to_string(key, ',') AS key FROM k WHERE NOT EXISTS (SELECT 1 FROM k s WHERE len(s.key) < len(k.key) AND list_has_all(k.key, s.key))"


def _composite(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    found = profile.find_composite_keys(full(spark, sf_dir, (table,)).tables[table])
    return spark.createDataFrame([(",".join(k),) for k in found], "key string")


for _t, _n in (("conversations", ""), ("lineitem", "_lineitem"), ("orders", "_orders")):
    add(f"m06_composite_keys{_n}", lambda s, d, t=_t: _composite(s, d, t), _composite_sql(_t))


NAMED = {
    "edit": "greatest(0, 1 - levenshtein(x, y)::DOUBLE / greatest(length(x), length(y)))",
    "token": f"CASE WHEN len(list_distinct(list_concat({q.words('x')}, {q.words('y')}))) > 0 THEN len(list_intersect(list_distinct({q.words('x')}), list_distinct({q.words('y')})))::DOUBLE / len(list_distinct(list_concat({q.words('x')}, {q.words('y')}))) ELSE 0 END",
    "trigram": "len(list_intersect(gx, gy))::DOUBLE / len(list_distinct(list_concat(gx, gy)))",
}
NAMED["hybrid"] = f"greatest({NAMED['edit']}, {NAMED['token']}, {NAMED['trigram']})"
for _m in naming.METHODS:
    _sql = (
        f"WITH {q.schema(STAR)}, {q.PLAIN}, g AS (SELECT tab, col, plain, list_distinct(list_transform(range(1, length(plain) + 2), lambda i: substring('  ' || plain || ' ', i, 3))) AS gr FROM plain), "
        f"p AS (SELECT a.tab AS t1, a.col AS c1, b.tab AS t2, b.col AS c2, a.plain AS x, b.plain AS y, a.gr AS gx, b.gr AS gy FROM g a JOIN g b ON a.tab < b.tab) SELECT t1, c1, t2, c2, round({NAMED[_m]}, 6) AS score FROM p"
    )

    def _named(spark: SparkSession, sf_dir: str, m: str = _m) -> DataFrame:
        p = naming.with_stripped(full(spark, sf_dir, STAR).schema_rows())
        x, y = (p.select(F.col("tab").alias(f"t{i}"), F.col("col").alias(f"c{i}"), F.col("plain").alias(f"p{i}")) for i in (1, 2))
        return x.join(y, F.col("t1") < F.col("t2")).select("t1", "c1", "t2", "c2", F.round(naming.name_sim(F.col("p1"), F.col("p2"), m), 6).alias("score"))

    add(f"m07_name_{_m}", _named, _sql)


@query("m08_references", f"WITH {q.references(STAR)} SELECT * FROM ref")
def references(spark: SparkSession, sf_dir: str) -> DataFrame:
    return represent.find_references(full(spark, sf_dir, STAR))


@query("m08_references_all_tables", f"WITH {q.references(GIVEN)} SELECT * FROM ref")
def references_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return represent.find_references(full(spark, sf_dir))


@query("m08_inclusion_test", "SELECT 'lineitem.l_orderkey' AS src, 'orders.o_orderkey' AS dst, NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey NOT IN (SELECT o_orderkey FROM orders)) AS included UNION ALL SELECT 'orders.o_orderkey', 'lineitem.l_orderkey', NOT EXISTS (SELECT 1 FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem))")
def inclusion(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = full(spark, sf_dir, STAR).tables
    a, b = t["lineitem"].select("l_orderkey"), t["orders"].select("o_orderkey")
    return spark.createDataFrame([("lineitem.l_orderkey", "orders.o_orderkey", represent.verify_inclusion(a, b)), ("orders.o_orderkey", "lineitem.l_orderkey", represent.verify_inclusion(b, a))], "src string, dst string, included boolean")


@query("m08_sketch_prefilter", f"WITH {q.long_values(STAR)}, siz AS (SELECT tab, col, family, count(*) AS n FROM vals GROUP BY ALL), p AS (SELECT x.tab AS t1, x.col AS c1, y.tab AS t2, y.col AS c2, x.n, (SELECT count(*) FROM vals a JOIN vals b ON a.v = b.v WHERE a.tab = x.tab AND a.col = x.col AND b.tab = y.tab AND b.col = y.col) AS k FROM siz x JOIN siz y ON x.tab <> y.tab AND x.family = 'integer' AND y.family = 'integer') SELECT t1, c1, t2, c2 FROM p WHERE n = k")
def sketch_prefilter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Inclusions among integer columns: pairs that sketches do not rule out, verified by their values."""
    c = full(spark, sf_dir, STAR)
    own = [a for a in c.attributes() if a.family == "integer"]
    names = spark.createDataFrame([(a.id, a.table, a.name) for a in own], "cid int, tab string, col string")
    pairs = spark.createDataFrame([(a.id, b.id) for a in own for b in own if a.table != b.table], "src int, dst int")
    left = represent.sketch_non_subsets(profile.sketch_columns(c), pairs).select("src", "dst")
    sets = profile.value_sets(c)
    shared = profile.column_overlaps(sets).withColumns({"src": F.col("c1"), "dst": F.col("c2")})
    both = shared.select("src", "dst", "shared").union(shared.select("dst", "src", "shared"))
    sized = left.join(profile.column_sizes(sets).withColumnRenamed("cid", "src"), "src").join(both, ["src", "dst"]).where("shared = size")
    x, y = names.toDF("src", "t1", "c1"), names.toDF("dst", "t2", "c2")
    return sized.join(x, "src").join(y, "dst").select("t1", "c1", "t2", "c2")


_RANKED = "allv AS ({0}), vals AS (SELECT tab, col, family, v FROM (SELECT *, row_number() OVER (PARTITION BY tab, col ORDER BY md5(v)) AS i FROM allv) WHERE i <= 4000)"


def sampled(sql: str) -> str:
    """The same query over 4,000 values of each column, those of smallest hash; keys (``keyz``) still come from all values."""
    import re

    body = re.search(r"vals AS \((SELECT DISTINCT .*? WHERE v IS NOT NULL)\)", sql).group(1)
    sql = sql.replace(f"vals AS ({body})", _RANKED.format(body), 1)
    return sql.replace("keyz AS (SELECT tab, col FROM siz JOIN", "keyz AS (SELECT tab, col FROM (SELECT tab, col, count(*) AS size FROM allv GROUP BY ALL) JOIN")


add("m08_references_sampled", lambda s, d: represent.find_references(full(s, d), sample=4000), sampled(f"WITH {q.references(GIVEN)} SELECT * FROM ref"))
add("m18_column_jaccard_sampled", lambda s, d: rounded(represent.column_jaccard(full(s, d), sample=4000), "jaccard"), sampled(f"WITH {q.jaccard(GIVEN)} SELECT t1, c1, t2, c2, round(jaccard, 6) AS jaccard FROM jac"))


@query("m09_reject_reasons", f"WITH {q.candidates(STAR)} SELECT src_table, src_col, dst_table, dst_col, CASE WHEN NOT included THEN 1 WHEN src_size <= 2 THEN 2 WHEN cover <= 0.8 THEN 3 WHEN name <= 0.5 THEN 4 ELSE 0 END AS reason FROM cand")
def reject_reasons(spark: SparkSession, sf_dir: str) -> DataFrame:
    return represent.explain_references(represent.reference_candidates(full(spark, sf_dir, STAR))).select("src_table", "src_col", "dst_table", "dst_col", "reason")


@query("m09_reject_rollup", f"WITH {q.candidates(STAR)}, r AS (SELECT dst_table, CASE WHEN NOT included THEN 1 WHEN src_size <= 2 THEN 2 WHEN cover <= 0.8 THEN 3 WHEN name <= 0.5 THEN 4 ELSE 0 END AS reason FROM cand) SELECT reason, dst_table, count(*) AS n FROM r GROUP BY ROLLUP (reason, dst_table)")
def reject_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return represent.explain_references(represent.reference_candidates(full(spark, sf_dir, STAR))).rollup("reason", "dst_table").agg(F.count("*").alias("n"))


_GATED = f"WITH {q.references(STAR)}, tok AS ({q.vector(tables=STAR).split(', tok AS (', 1)[1]} SELECT ref.* FROM ref JOIN sim ON sim > 0.1 AND ((a = src_table AND b = dst_table) OR (b = src_table AND a = dst_table))"


@query("m10_references_gated", _GATED)
def references_gated(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = full(spark, sf_dir, STAR)
    gate = represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(c)))
    return represent.find_references(c, gate=gate, least_sim=0.1)


@query("m11_tokens_table_names", f"WITH {q.tokens(parts=('table',))} SELECT * FROM tf")
def tokens_tables(spark: SparkSession, sf_dir: str) -> DataFrame:
    return represent.schema_tokens(full(spark, sf_dir), ("table",))


@query("m12_tokens_all_names", f"WITH {q.tokens()} SELECT * FROM tf")
def tokens_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return represent.schema_tokens(full(spark, sf_dir))


@query("m12_tokens_worked", "SELECT * FROM (VALUES ('invoice', 2), ('status', 2), ('id', 1), ('code', 1)) AS x(token, tf)")
def tokens_worked(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = Catalog(spark, {"InvoiceStatus": spark.createDataFrame([], "InvoiceID int, StatusCode string")})
    return represent.schema_tokens(c).select("token", F.col("tf").cast("int"))


add("m13_tokens_values", lambda s, d: represent.schema_tokens(full(s, d), ("value",)), f"WITH {q.long_values(GIVEN)}, s AS (SELECT tab, col, v FROM (SELECT *, row_number() OVER (PARTITION BY tab, col ORDER BY md5(v)) AS i FROM vals WHERE family = 'textual') WHERE i <= 4000), k AS (SELECT tab, unnest(list_filter(regexp_split_to_array(lower(v), '[^\\p{{L}}\\p{{N}}]+'), lambda w: w <> '')) AS token FROM s) SELECT tab, token, count(*) AS tf FROM k GROUP BY ALL")


for _s in represent.SCHEMES:
    add(f"m14_weights_{_s}", lambda s, d, x=_s: rounded(represent.weight_tokens(represent.schema_tokens(full(s, d)), x), "weight"), f"WITH {q.tokens()}, {q.weights(_s)} SELECT tab, token, round(weight, 6) AS weight FROM w")
for _m in represent.VECTOR_METHODS:
    add(f"m1{5 if _m == 'cosine' else 6}_similarity_{_m}", lambda s, d, x=_m: rounded(represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(full(s, d))), x), "sim"), f"WITH {q.vector(_m)} SELECT a, b, round(sim, 6) AS sim FROM sim")


@query("m17_linkage_graph", f"WITH {q.graph(STAR)} SELECT * FROM edg")
def graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    return represent.linkage_graph(represent.find_references(full(spark, sf_dir, STAR)))


@query("m18_column_jaccard", f"WITH {q.jaccard(STAR)} SELECT t1, c1, t2, c2, round(jaccard, 6) AS jaccard FROM jac")
def column_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(represent.column_jaccard(full(spark, sf_dir, STAR)), "jaccard")


@query("m18_column_jaccard_all_tables", f"WITH {q.jaccard(GIVEN)} SELECT t1, c1, t2, c2, round(jaccard, 6) AS jaccard FROM jac")
def column_jaccard_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(represent.column_jaccard(full(spark, sf_dir)), "jaccard")




@query("m18_sketch_jaccard", f"WITH {q.jaccard(GIVEN)} SELECT t1, c1, t2, c2, true AS near FROM jac WHERE jaccard > 0.1")
def sketch_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether the sketched similarity of each pair above .1 is within .05 of the exact one."""
    c = full(spark, sf_dir)
    exact = represent.column_jaccard(c).where("jaccard > 0.1").withColumnRenamed("jaccard", "exact")
    found = exact.join(represent.sketch_jaccard(c), ["t1", "c1", "t2", "c2"], "left")
    return found.select("t1", "c1", "t2", "c2", (F.abs(F.coalesce("jaccard", F.lit(0.0)) - F.col("exact")) <= 0.05).alias("near"))


_WIDE = q.values("wid", "tab, width", [(t, len(q.SCHEMA[t])) for t in GIVEN])
_SIMS = f"{q.GREEDY}, {_WIDE} SELECT a, b, round(s / greatest(p.width, r.width), 6) AS sim FROM (SELECT t1 AS a, t2 AS b, sum(jaccard) AS s FROM gm GROUP BY ALL) JOIN wid p ON p.tab = a JOIN wid r ON r.tab = b"


@query("m19_greedy_matching", f"WITH RECURSIVE {q.jaccard(STAR)}, {q.GREEDY} SELECT t1, c1, t2, c2, round(jaccard, 6) AS jaccard, step FROM gm")
def greedy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(represent.match_columns(represent.column_jaccard(full(spark, sf_dir, STAR))), "jaccard")


@query("m19_matching_worked", "SELECT * FROM (VALUES ('InvoiceID', 'InvoiceID', 0.75::DOUBLE, 1), ('StatusCode', 'TermType', 0.15::DOUBLE, 2)) AS x(c1, c2, jaccard, step)")
def greedy_worked(spark: SparkSession, sf_dir: str) -> DataFrame:
    return represent.match_columns(invoice.jaccard_frame(spark)).select("c1", "c2", "jaccard", "step")


@query("m20_value_similarity", f"WITH RECURSIVE {q.jaccard(STAR)}, {_SIMS}")
def value_similarity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(represent.similarity_of_values(full(spark, sf_dir, STAR)), "sim")


@query("m20_similarity_worked", "SELECT 'InvoiceStatus' AS a, 'InvoiceTerm' AS b, 0.45::DOUBLE AS sim")
def similarity_worked(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(represent.value_similarity(invoice.jaccard_frame(spark), spark.createDataFrame([("InvoiceStatus", 2), ("InvoiceTerm", 2)], "tab string, width int")), "sim")


#: All one-to-one matchings of two tables' columns, of which the best sum counts.
_ALL_MATCHINGS = f"""rk AS (SELECT *, row_number() OVER (PARTITION BY t1, t2 ORDER BY c1, c2) AS r FROM jac),
am AS (SELECT t1, t2, 0 AS r, []::VARCHAR[] AS us, []::VARCHAR[] AS vs, 0.0::DOUBLE AS s FROM jac GROUP BY ALL
  UNION ALL SELECT n.t1, n.t2, n.r, list_append(us, n.c1), list_append(vs, n.c2), s + n.jaccard FROM am JOIN rk n ON n.t1 = am.t1 AND n.t2 = am.t2 AND n.r > am.r AND NOT list_contains(us, n.c1) AND NOT list_contains(vs, n.c2)),
{_WIDE} SELECT t1 AS a, t2 AS b, round(max(s) / any_value(greatest(p.width, x.width)), 6) AS sim FROM am JOIN wid p ON p.tab = t1 JOIN wid x ON x.tab = t2 GROUP BY ALL"""
add("m21_similarity_optimal", lambda s, d: rounded(represent.similarity_of_values(full(s, d, STAR), "optimal"), "sim"), f"WITH RECURSIVE {q.jaccard(STAR)}, {_ALL_MATCHINGS}")


@query("m21_similarity_sketched", f"WITH RECURSIVE {q.jaccard(GIVEN)}, {q.GREEDY}, {_WIDE}, sm AS (SELECT a, b, s / greatest(p.width, r.width) AS sim FROM (SELECT t1 AS a, t2 AS b, sum(jaccard) AS s FROM gm GROUP BY ALL) JOIN wid p ON p.tab = a JOIN wid r ON r.tab = b) SELECT a, b, true AS near FROM sm")
def similarity_sketched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether each two tables' sketched similarity is within .02 of the exact one."""
    c = full(spark, sf_dir)
    exact = represent.similarity_of_values(c).withColumnRenamed("sim", "exact")
    found = exact.join(represent.similarity_of_values(c, sketched=True), ["a", "b"], "left")
    return found.select("a", "b", (F.abs(F.coalesce("sim", F.lit(0.0)) - F.col("exact")) <= 0.02).alias("near"))


add("m21_similarity_sampled", lambda s, d: rounded(represent.similarity_of_values(full(s, d), sample=4000), "sim"), sampled(f"WITH RECURSIVE {q.jaccard(GIVEN)}, {_SIMS}"))


@query("m21_similarity_max", f"WITH {q.jaccard(STAR)} SELECT t1 AS a, t2 AS b, round(max(jaccard), 6) AS sim FROM jac GROUP BY ALL")
def similarity_max(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(represent.similarity_of_values(full(spark, sf_dir, STAR), "max"), "sim")


def _mask_sql() -> str:
    parts = [f"SELECT '{t}' AS tab, '{c}' AS col, 'dense_surrogate' AS reason FROM (SELECT min({c}) AS lo, max({c}) AS hi, count(DISTINCT {c}) AS n FROM {t}) WHERE lo IN (0, 1) AND hi - lo = n - 1" for t in GIVEN for c, k in q.SCHEMA[t] if k == q.I]
    return " UNION ALL ".join(parts)


@query("m22_mask", _mask_sql())
def mask(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profile.mask_columns(profile.profile_columns(full(spark, sf_dir), exact=True))


add("m22_mask_audit_columns", lambda s, d: profile.mask_columns(profile.profile_columns(derived(s, d, "cat_audit"), exact=True), ("audit_time",)), " UNION ALL ".join(f"SELECT '{t}' AS tab, '{c}' AS col, 'audit_time' AS reason" for t in STAR for c in ("create_dt", "del_dt")))


_MASKED = f"WITH RECURSIVE msk AS ({_mask_sql()}), {q.long_values(GIVEN).replace('vals AS (', 'allv AS (', 1)}, vals AS (SELECT * FROM allv WHERE (tab, col) NOT IN (SELECT tab, col FROM msk)), {q.jaccard(GIVEN).split(', siz AS (', 1)[1].join(['siz AS (', ''])}, {_SIMS}"


@query("m22_similarity_masked", _MASKED)
def similarity_masked(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = full(spark, sf_dir)
    return rounded(represent.similarity_of_values(c, masked=profile.mask_columns(profile.profile_columns(c, exact=True))), "sim")
