"""Parts of the checking SQL that follow from the given tables' schemas."""

from __future__ import annotations

from ..functions.invoice import EDGES, JACCARD, TABLES, labelled
from ..sources.catalog import GIVEN, STAR

I, D, X, T, U = "integer", "decimal", "textual", "date", "unsupported"
SCHEMA: dict[str, tuple[tuple[str, str], ...]] = {
    "region": (("r_regionkey", I), ("r_name", X)),
    "nation": (("n_nationkey", I), ("n_name", X), ("n_regionkey", I)),
    "customer": (("c_custkey", I), ("c_name", X), ("c_nationkey", I), ("c_acctbal", D), ("c_mktsegment", X)),
    "supplier": (("s_suppkey", I), ("s_name", X), ("s_nationkey", I), ("s_acctbal", D)),
    "part": (("p_partkey", I), ("p_name", X), ("p_brand", X), ("p_type", X), ("p_size", I), ("p_retailprice", D)),
    "orders": (("o_orderkey", I), ("o_custkey", I), ("o_orderstatus", X), ("o_totalprice", D), ("o_orderdate", T), ("o_orderpriority", X)),
    "lineitem": (
        ("l_orderkey", I), ("l_partkey", I), ("l_suppkey", I), ("l_linenumber", I), ("l_quantity", D), ("l_extendedprice", D), ("l_discount", D), ("l_tax", D),
        ("l_returnflag", X), ("l_linestatus", X), ("l_shipdate", T),
    ),
    "events": (("event_id", I), ("ts", T), ("user_id", I), ("event_type", X), ("value", D), ("props", X)),
    "documents": (("doc_id", I), ("text", X), ("lang", X), ("source", X), ("n_chars", I)),
    "embeddings": (("vec_id", I), ("embedding", U), ("label", I)),
    "pages": (("page_id", I), ("url", X), ("html", X)),
    "benchmark": (("item_id", I), ("text", X)),
    "labels": (("doc_id", I), ("quality", I), ("toxic", I)),
    "conversations": (("conv_id", I), ("turn", I), ("role", X), ("text", X)),
}


def lit(x: str | int | float | None) -> str:
    return "NULL" if x is None else "'" + x.replace("'", "''") + "'" if isinstance(x, str) else repr(x)


def values(name: str, columns: str, rows) -> str:
    return f"{name}({columns}) AS (VALUES " + ", ".join("(" + ", ".join(map(lit, r)) + ")" for r in rows) + ")"


def canonical(column: str, family: str) -> str:
    if family == I:
        return f"CAST(CAST({column} AS BIGINT) AS VARCHAR)"
    if family == D:
        return f"CAST(CAST({column} AS DECIMAL(38,6)) AS VARCHAR)"
    if family == T:
        return f"strftime({column}, '%Y-%m-%d %H:%M:%S.%f')"
    return f"lower(trim({column}))"


def schema(tables=GIVEN) -> str:
    return values("sch", "tab, col, family", [(t, c, k) for t in tables for c, k in SCHEMA[t]])


def long_values(tables=STAR) -> str:
    parts = [f"SELECT '{t}' AS tab, '{c}' AS col, '{k}' AS family, {canonical(c, k)} AS v FROM {t}" for t in tables for c, k in SCHEMA[t] if k != U]
    return "vals AS (SELECT DISTINCT * FROM (" + " UNION ALL ".join(parts) + ") WHERE v IS NOT NULL)"


def words(x: str) -> str:
    humps = rf"regexp_replace(regexp_replace({x}, '([a-z0-9])([A-Z])', '\1_\2', 'g'), '([A-Z]+)([A-Z][a-z])', '\1_\2', 'g')"
    digits = rf"regexp_replace(regexp_replace({humps}, '([A-Za-z])([0-9])', '\1_\2', 'g'), '([0-9])([A-Za-z])', '\1_\2', 'g')"
    return rf"list_filter(regexp_split_to_array(regexp_replace(lower({digits}), '([a-z]{{2,}})(key|id|date|no|cd)(_|$)', '\1_\2\3', 'g'), '[^a-z0-9]+'), lambda w: w <> '')"


PLAIN = r"""pre AS (SELECT tab, col, family, regexp_extract(col, '^([a-z]{1,2}_)', 1) AS p FROM sch),
plain AS (SELECT tab, col, family, CASE WHEN min(p) OVER w = max(p) OVER w AND min(p) OVER w <> '' THEN regexp_replace(col, '^[a-z]{1,2}_', '') ELSE col END AS plain
  FROM pre WINDOW w AS (PARTITION BY tab))"""


def tokens(tables=GIVEN, parts=("table", "column")) -> str:
    """CTEs up to tf(tab, token, tf)."""
    found = []
    if "table" in parts:
        found.append(f"SELECT tab, unnest({words('tab')}) AS token FROM (SELECT DISTINCT tab FROM sch)")
    if "column" in parts:
        found.append(f"SELECT tab, unnest({words('plain')}) AS token FROM plain")
    return f"{schema(tables)}, {PLAIN}, tok AS ({' UNION ALL '.join(found)}), tf AS (SELECT tab, token, count(*) AS tf FROM tok GROUP BY ALL)"


WEIGHTS = {
    "tf": "CAST(tf AS DOUBLE)", "log_tf": "1 + ln(tf)", "binary": "1.0::DOUBLE", "tfidf": "tf * ln(n / df)", "tfidf_smooth": "tf * ln(1 + n / df)",
    "tfidf_prob": "tf * CASE WHEN n > 2 * df THEN ln((n - df) / df) ELSE 0 END",
}


def weights(scheme: str = "tfidf_smooth") -> str:
    return (
        "cnt AS (SELECT count(DISTINCT tab)::DOUBLE AS n FROM tf), dfs AS (SELECT token, count(DISTINCT tab) AS df FROM tf GROUP BY token), "
        f"w AS (SELECT * FROM (SELECT tab, token, {WEIGHTS[scheme]} AS weight FROM tf JOIN dfs USING (token), cnt) WHERE weight > 0)"
    )


def similarity(method: str = "cosine") -> str:
    """CTE sim(a, b, sim) from w."""
    made = {
        "cosine": "dot / sqrt(sqa * sqb)", "jaccard": "n::DOUBLE / (ka + kb - n)", "dice": "2.0 * n / (ka + kb)", "overlap": "n::DOUBLE / least(ka, kb)",
        "euclidean": "1 / (1 + sqrt(greatest(0, sqa + sqb - 2 * dot)))",
    }[method]
    return (
        "nrm AS (SELECT tab, sum(weight * weight) AS sq, count(*) AS k FROM w GROUP BY tab), "
        "dots AS (SELECT x.tab AS a, y.tab AS b, sum(x.weight * y.weight) AS dot, count(*) AS n FROM w x JOIN w y ON x.token = y.token AND x.tab < y.tab GROUP BY ALL), "
        f"sim AS (SELECT a, b, {made} AS sim FROM (SELECT d.*, p.sq AS sqa, p.k AS ka, q.sq AS sqb, q.k AS kb FROM dots d JOIN nrm p ON p.tab = a JOIN nrm q ON q.tab = b))"
    )


def vector(method: str = "cosine", scheme: str = "tfidf_smooth", tables=GIVEN, parts=("table", "column")) -> str:
    return f"{tokens(tables, parts)}, {weights(scheme)}, {similarity(method)}"


def candidates(tables=STAR) -> str:
    """CTEs up to cand(src_table, src_col, dst_table, dst_col, src_size, dst_size, shared, cover, name, included)."""
    rows = " UNION ALL ".join(f"SELECT '{t}' AS tab, count(*) AS n FROM {t}" for t in tables)
    nulls = " UNION ALL ".join(f"SELECT '{t}' AS tab, '{c}' AS col, count(*) - count({c}) AS z FROM {t}" for t in tables for c, _ in SCHEMA[t])
    return (
        f"{schema(tables)}, {PLAIN}, {long_values(tables)}, rws AS ({rows}), nls AS ({nulls}), siz AS (SELECT tab, col, count(*) AS size FROM vals GROUP BY ALL), "
        "keyz AS (SELECT tab, col FROM siz JOIN rws USING (tab) JOIN nls USING (tab, col) WHERE size = n AND z = 0), "
        "shr AS (SELECT x.tab AS t1, x.col AS c1, y.tab AS t2, y.col AS c2, count(*) AS shared FROM vals x JOIN vals y ON x.v = y.v AND x.family = y.family WHERE (x.tab, x.col) <> (y.tab, y.col) GROUP BY ALL), "
        "cand AS (SELECT b.tab AS src_table, b.col AS src_col, a.tab AS dst_table, a.col AS dst_col, coalesce(sb.size, 0) AS src_size, sa.size AS dst_size, coalesce(shared, 0) AS shared, "
        "coalesce(sb.size, 0)::DOUBLE / sa.size AS cover, greatest(0, 1 - levenshtein(b.plain, a.plain)::DOUBLE / greatest(length(a.plain), length(b.plain))) AS name, "
        "coalesce(shared, 0) = coalesce(sb.size, 0) AS included "
        "FROM plain a JOIN keyz k ON a.tab = k.tab AND a.col = k.col JOIN siz sa ON sa.tab = a.tab AND sa.col = a.col "
        "JOIN plain b ON a.family = b.family AND a.tab <> b.tab AND b.family <> 'unsupported' LEFT JOIN siz sb ON sb.tab = b.tab AND sb.col = b.col "
        "LEFT JOIN shr ON t1 = b.tab AND c1 = b.col AND t2 = a.tab AND c2 = a.col)"
    )


def references(tables=STAR, cover: float = 0.8, card: int = 2, name: float = 0.5) -> str:
    return f"{candidates(tables)}, ref AS (SELECT src_table, src_col, dst_table, dst_col FROM cand WHERE included AND src_size > {card} AND cover > {cover} AND name > {name})"


def graph(tables=STAR) -> str:
    """CTEs up to edg(u, v)."""
    return f"{references(tables)}, edg AS (SELECT DISTINCT least(src_table, dst_table) AS u, greatest(src_table, dst_table) AS v FROM ref)"


def jaccard(tables=STAR) -> str:
    return (
        f"{long_values(tables)}, siz AS (SELECT tab, col, count(*) AS size FROM vals GROUP BY ALL), "
        "shr AS (SELECT x.tab AS t1, x.col AS c1, y.tab AS t2, y.col AS c2, count(*) AS shared FROM vals x JOIN vals y ON x.v = y.v AND x.family = y.family AND x.tab < y.tab GROUP BY ALL), "
        "jac AS (SELECT t1, c1, t2, c2, shared::DOUBLE / (p.size + q.size - shared) AS jaccard FROM shr JOIN siz p ON p.tab = t1 AND p.col = c1 JOIN siz q ON q.tab = t2 AND q.col = c2)"
    )


#: Greedy matching as recursion: the best open pair of each two tables joins, pairs with a used column leave.
GREEDY = """rk AS (SELECT *, row_number() OVER (PARTITION BY t1, t2 ORDER BY round(jaccard, 9) DESC, c1, c2) AS r FROM jac),
gm AS (
  SELECT t1, t2, r, c1, c2, jaccard, [c1] AS us, [c2] AS vs, 1 AS step FROM rk WHERE r = 1
  UNION ALL
  SELECT t1, t2, r, c1, c2, jaccard, us, vs, step FROM (
    SELECT n.t1, n.t2, n.r, n.c1, n.c2, n.jaccard, list_append(g.us, n.c1) AS us, list_append(g.vs, n.c2) AS vs, g.step + 1 AS step,
      row_number() OVER (PARTITION BY n.t1, n.t2 ORDER BY n.r) AS k
    FROM gm g JOIN rk n ON n.t1 = g.t1 AND n.t2 = g.t2 AND n.r > g.r AND NOT list_contains(g.us, n.c1) AND NOT list_contains(g.vs, n.c2)) WHERE k = 1
)"""

#: From vtx(tab) and edg(u, v): all simple paths, of which the shortest count.
PATHS = """both_ways AS (SELECT u, v FROM edg UNION SELECT v, u FROM edg),
walk AS (SELECT tab AS s, tab AS t, [tab] AS path FROM vtx UNION ALL SELECT s, v, list_append(path, v) FROM walk JOIN both_ways ON t = u WHERE NOT list_contains(path, v)),
short AS (SELECT s, t, path FROM (SELECT *, len(path) AS l, min(len(path)) OVER (PARTITION BY s, t) AS m FROM walk) WHERE l = m AND s < t),
npath AS (SELECT s, t, count(*) AS n FROM short GROUP BY ALL)"""
ON_EDGES = """SELECT u, v, round(coalesce(sum(part), 0), 6) AS score FROM edg LEFT JOIN (
  SELECT least(a, b) AS x, greatest(a, b) AS y, 1.0 / n AS part FROM (SELECT s, t, unnest(path[1:len(path)-1]) AS a, unnest(path[2:]) AS b FROM short) JOIN npath USING (s, t)) ON x = u AND y = v GROUP BY ALL"""
ON_ITEMS = """SELECT tab, round(coalesce(sum(part), 0), 6) AS score FROM vtx LEFT JOIN (
  SELECT a, 1.0 / n AS part FROM (SELECT s, t, unnest(path[2:len(path)-1]) AS a FROM short) JOIN npath USING (s, t)) ON a = tab GROUP BY ALL"""


def component_ctes(edges: str = "edg") -> str:
    """reach and comp(tab, cluster) from vtx(tab) and edges (u, v)."""
    return (
        f"adj AS (SELECT u, v FROM {edges} UNION SELECT v, u FROM {edges}), reach AS (SELECT tab AS s, tab AS t FROM vtx UNION SELECT s, v FROM reach JOIN adj ON t = u), "
        "comp AS (SELECT s AS tab, min(t) AS cluster FROM reach GROUP BY s)"
    )


def vertices(tables=GIVEN) -> str:
    return values("vtx", "tab", [(t,) for t in tables])


INVOICE_EDGES = values("edg", "u, v", [tuple(sorted(e)) for e in EDGES])
INVOICE_VERTICES = values("vtx", "tab", [(t,) for t in TABLES])
INVOICE_JACCARD = values("jac", "t1, c1, t2, c2, jaccard", JACCARD)


def invoice_labels(which=("B1", "B2", "B3"), name: str = "lab") -> str:
    return values(name, "clusterer, tab, cluster", [(b, t, c) for b, x in labelled(which).items() for t, c in x.items()])


def used_columns(tables=GIVEN) -> str:
    """The schema's columns that hold a value in some row, as sch(tab, col, family)."""
    each = lambda x: "unnest([" + ", ".join(x) + "])"
    rows = " UNION ALL ".join(f"SELECT '{t}' AS tab, {each(lit(c) for c, _ in SCHEMA[t])} AS col, {each(f'count({c})' for c, _ in SCHEMA[t])} AS n FROM {t}" for t in tables)
    whole = values("whole", "tab, col, family", [(t, c, k) for t in tables for c, k in SCHEMA[t]])
    return f"{whole}, filled AS ({rows}), sch AS (SELECT tab, col, family FROM whole JOIN filled USING (tab, col) WHERE n > 0)"


def content_labels(name: str = "lab") -> str:
    """Labels of the star's tables by what they hold: digits of the number of rows, of a row's mean number of characters of text, of the number of the last column's values."""
    chars = lambda t: " + ".join(["0", *(f"coalesce(length({c}), 0)" for c, k in SCHEMA[t] if k == X)])
    rows = " UNION ALL ".join(f"SELECT '{t}' AS tab, count(*) AS rows, coalesce(sum({chars(t)}), 0)::BIGINT // greatest(count(*), 1) AS text, count(DISTINCT {SCHEMA[t][-1][0]}) AS kinds FROM {t}" for t in STAR)
    by = " UNION ALL ".join(f"SELECT '{k}' AS clusterer, tab, length({k}::VARCHAR)::VARCHAR AS cluster FROM held" for k in ("rows", "text", "kinds"))
    return f"held AS ({rows}), {name} AS ({by})"


def meta(labels: str = "lab", linkage: str = "single") -> str:
    """mrg(step, level, tab, cluster): the likest two clusters merge by their votes; meta(tab, cluster): the version of the largest mean gap, the earliest of equals."""
    link = {"single": "max", "complete": "min", "average": "avg"}[linkage]
    return (
        f"sm AS (SELECT x.tab AS a, y.tab AS b, count(*) FILTER (WHERE x.cluster = y.cluster)::DOUBLE / count(*) AS s FROM {labels} x JOIN {labels} y ON x.clusterer = y.clusterer AND x.tab <> y.tab GROUP BY ALL), "
        f"mrg AS (SELECT 0 AS step, 1.0::DOUBLE AS level, tab, tab AS cluster FROM (SELECT DISTINCT tab FROM {labels}) UNION ALL "
        "SELECT step + 1, m.s, tab, CASE WHEN cluster = m.y THEN m.x ELSE cluster END FROM mrg, ("
        f"SELECT p.cluster AS x, o.cluster AS y, {link}(s) AS s FROM mrg p JOIN mrg o ON p.cluster < o.cluster JOIN sm ON a = p.tab AND b = o.tab GROUP BY ALL ORDER BY round({link}(s), 9) DESC, x, y LIMIT 1) m), "
        "pm AS (SELECT p.step, p.cluster AS x, o.cluster AS y, avg(s) AS s FROM mrg p JOIN mrg o ON p.step = o.step JOIN sm ON a = p.tab AND b = o.tab GROUP BY ALL), "
        "gp AS (SELECT c.step, c.n, coalesce(max(s) FILTER (WHERE y = cluster), 0) - coalesce(max(s) FILTER (WHERE y <> cluster), 0) AS gap FROM (SELECT step, cluster, count(*) AS n FROM mrg GROUP BY ALL) c LEFT JOIN pm ON pm.step = c.step AND x = cluster GROUP BY c.step, c.cluster, c.n), "
        "meta AS (SELECT tab, cluster FROM mrg WHERE step = (SELECT step FROM gp GROUP BY step ORDER BY round(sum(n * gap) / sum(n), 9) DESC, step LIMIT 1))"
    )


def expected_labels(which: str) -> str:
    """The printed clusters as the result of a query."""
    return "SELECT * FROM (VALUES " + ", ".join(f"({lit(t)}, {lit(c)})" for t, c in labelled((which,))[which].items()) + ") AS x(tab, cluster)"


#: Contingency of labels lab(clusterer, tab, cluster) with gold(tab, topic).
SCORES = """j AS (SELECT * FROM lab JOIN gold USING (tab)),
bo AS (SELECT clusterer, sum(n * (n - 1) / 2) AS both_ FROM (SELECT clusterer, cluster, topic, count(*) AS n FROM j GROUP BY ALL) GROUP BY clusterer),
fo AS (SELECT clusterer, sum(n * (n - 1) / 2) AS found FROM (SELECT clusterer, cluster, count(*) AS n FROM j GROUP BY ALL) GROUP BY clusterer),
go AS (SELECT clusterer, sum(n * (n - 1) / 2) AS gold_ FROM (SELECT clusterer, topic, count(*) AS n FROM j GROUP BY ALL) GROUP BY clusterer),
sc AS (SELECT clusterer, both_, found, gold_, CASE WHEN found > 0 THEN both_ / found WHEN gold_ = 0 THEN 1.0 ELSE 0.0 END AS p, CASE WHEN gold_ > 0 THEN both_ / gold_ ELSE 1.0 END AS r FROM bo JOIN fo USING (clusterer) JOIN go USING (clusterer)),
scores AS (SELECT clusterer, both_::BIGINT AS both, found::BIGINT AS found, gold_::BIGINT AS gold, round(p, 6) AS precision, round(r, 6) AS recall, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0.0 END, 6) AS f1 FROM sc)"""


def gold(name: str, tables=None) -> str:
    from ..functions.gold import expert

    return values("gold", "tab, topic", [(t, k) for t, k in sorted(expert(name).items()) if tables is None or t in tables])
