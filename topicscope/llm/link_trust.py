"""URL verdicts: rules first, then trust and distrust spread over the link graph of hosts, in DataFrame operations only.

Rules name a host (and so its subdomains) and a path prefix; the longest that fits decides. Pages without a rule are
judged by their host: hosts are joined by weighted edges, one for each pair of hosts with a link between their pages. Personalised
PageRank carries trust along the edges from hosts whose pages rules allow; distrust goes against the edges from hosts whose
pages rules block, to those that link to them. Seeds weigh the share of the host's pages that a rule decides. What a host gets is
carried on until all that still moves is below ``tolerance`` of the seeds. A host is blocked if its distrust exceeds its trust and reaches
``least * (1 - damping)``, the rank that a host of which rules block the share ``least`` has from its own seed alone; hosts of which
nothing is known are allowed.

Links are the absolute and scheme-relative targets of ``href`` attributes. Edges are summed per pair of hosts where
the pages are read, before anything is joined; a hub has one edge per neighbour, however many pages it has. The edges of a hub
are dealt into parts of ``PART`` at most, and its rank is sent to each; pages of large hosts get their verdict where they are read.

Defined results: a url that is null or lacks ``://`` has an empty host and path, fits no rule and is allowed; null html has
no links; repeated rows are judged alike; an empty table gives no rows.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import join_split, written

#: (verdict, host, path)
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))
#: Edges of one host that are joined together.
PART = 100_000
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
HREF = r"""(?i)href\s*=\s*["']?((?:[a-z][a-z0-9+.-]*:)?//[^"'\s>]+)"""


def host_of(url: Column) -> Column:
    after = F.substring_index(F.substring_index(F.substring_index(_after(url), "/", 1), "?", 1), "#", 1)
    return F.translate(after, UPPER, UPPER.lower())


def _after(url: Column) -> Column:
    """What follows the first ``://``; empty for a url without it."""
    at = F.instr(url, "://")
    return F.when(at > 0, F.substr(url, at + F.lit(3))).otherwise(F.lit(""))


def path_of(url: Column) -> Column:
    rest = F.substring_index(F.substring_index(_after(url), "?", 1), "#", 1)
    at = F.instr(rest, "/")
    return F.when(at > 0, F.substr(rest, at)).otherwise(F.lit(""))


def rule_for(host: Column, path: Column, rules: tuple = RULES) -> tuple[Column, Column]:
    """The longest fitting rule's text and verdict, null if none fits."""
    name = verdict = None
    for v, h, p in sorted(rules, key=lambda r: -len(r[1] + r[2])):
        fits = ((host == h) | F.endswith(host, F.lit(f".{h}"))) & F.startswith(path, F.lit(p))
        name = F.when(fits, h + p) if name is None else name.when(fits, h + p)
        verdict = F.when(fits, v) if verdict is None else verdict.when(fits, v)
    nothing = F.lit(None).cast("string")
    return (name, verdict) if rules else (nothing, nothing)


def host_edges(pages: DataFrame) -> DataFrame:
    """src, dst, weight: links between different hosts, weights summing to 1 for each src."""
    linked = pages.select(host_of(F.col("url")).alias("src"), F.explode(F.regexp_extract_all("html", F.lit(HREF), 1)).alias("to"))
    target = host_of(F.when(F.startswith("to", F.lit("//")), F.concat(F.lit("x:"), F.col("to"))).otherwise(F.col("to")))
    links = linked.select("src", target.alias("dst")).where("src <> '' and dst <> '' and src <> dst").groupBy("src", "dst").agg(F.count("*").alias("n"))
    return links


def spread(edges: DataFrame, seeds: DataFrame, damping: float = 0.85, tolerance: float = 1e-4, every: int = 8, part: int = PART) -> DataFrame:
    """host, rank: personalised PageRank of ``seeds`` (host, seed) over ``edges`` (src, dst, n); dead ends return nothing.

    Only what has come in anew moves on, so what is on the way shrinks by ``damping`` at least in every round. It ends when
    all ranks together lack less than ``tolerance`` of the seeds. What moves is written to the shared folder in each round;
    after ``every`` rounds the parts are summed, so plans stay short.
    """
    ranks = [seeds.select("host", ((1 - damping) * F.col("seed")).alias("rank"))]
    if edges.isEmpty():  # nothing can move
        return ranks[0]
    out = written(edges.groupBy("src").agg(F.sum("n").alias("total"), F.count("*").alias("degree")).withColumn("parts", F.ceil(F.col("degree") / part).cast("int")), "out")
    shared = join_split(edges, out, ["src"], "degree", edges.count())
    shares = written(shared.select("src", F.pmod(F.xxhash64("dst"), F.col("parts")).cast("int").alias("part"), "dst", (F.col("n") / F.col("total")).alias("share")), "shares")
    sent_to = out.select("src", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
    front, least = ranks[0], tolerance * (1 - damping) * (seeds.agg(F.sum("seed")).first()[0] or 0.0)
    while True:
        ways = sent_to.join(front.withColumnRenamed("host", "src"), "src")
        got = shares.join(ways, ["src", "part"]).groupBy("dst").agg(F.sum(F.col("share") * F.col("rank")).alias("got"))
        front = written(got.select(F.col("dst").alias("host"), (damping * F.col("got")).alias("rank")), "front")
        ranks.append(front)
        if (front.agg(F.sum("rank")).first()[0] or 0.0) <= least:
            return written(_summed(ranks), "ranks")
        if len(ranks) > every:
            ranks = [written(_summed(ranks), "ranks")]


def _summed(ranks: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, ranks).groupBy("host").agg(F.sum("rank").alias("rank"))


def host_verdicts(judged: DataFrame, pages: DataFrame, least: float = 0.1, damping: float = 0.85, tolerance: float = 1e-4) -> DataFrame:
    """host, n_pages, trust, distrust, blocked; ``judged`` has host and by_rule (the rule's verdict or null) per page."""
    hosts = judged.where("host <> ''").groupBy("host").agg(F.count("*").alias("n_pages"), (F.count_if(F.col("by_rule") == "allow") / F.count("*")).alias("good"), (F.count_if(F.col("by_rule") == "block") / F.count("*")).alias("bad"))
    hosts = written(hosts, "hosts")
    edges = written(host_edges(pages), "edges")
    trust = spread(edges, hosts.where("good > 0").select("host", F.col("good").alias("seed")), damping, tolerance).withColumnRenamed("rank", "trust")
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "n")
    distrust = spread(back, hosts.where("bad > 0").select("host", F.col("bad").alias("seed")), damping, tolerance).withColumnRenamed("rank", "distrust")
    known = hosts.select("host", "n_pages").join(trust, "host", "left").join(distrust, "host", "left").fillna(0.0, ["trust", "distrust"])
    return known.withColumn("blocked", (F.col("distrust") >= least * (1 - damping)) & (F.col("distrust") > F.col("trust")))


def judge_urls(pages: DataFrame, rules: tuple = RULES, least: float = 0.1, damping: float = 0.85, tolerance: float = 1e-4) -> DataFrame:
    """Per page: page_id, host, path, rule, verdict."""
    url = F.col("url")
    located = pages.select("page_id", F.coalesce(host_of(url), F.lit("")).alias("host"), F.coalesce(path_of(url), F.lit("")).alias("path"))
    name, verdict = rule_for(F.col("host"), F.col("path"), rules)
    judged = located.select("page_id", "host", "path", name.alias("rule"), verdict.alias("by_rule"))
    blocked = written(host_verdicts(judged, pages, least, damping, tolerance).where("blocked").select("host", F.lit(True).alias("blocked"), "n_pages"), "blocked")
    found = join_split(judged, blocked, ["host"], "n_pages", judged.count(), "left")
    return found.select("page_id", "host", "path", "rule", F.coalesce("by_rule", F.when(F.col("blocked"), "block").otherwise("allow")).alias("verdict"))


def _oracle() -> str:
    """The same as SQL: rules by length, links between hosts, and what moves along them for 80 rounds, by which less than a hundred-thousandth is left."""
    rules = ", ".join(f"('{v}', '{h}', '{p}')" for v, h, p in RULES)
    moved = lambda name, seed, a, b: (
        f"{name}0 AS (SELECT host, {seed} AS amount FROM hosts WHERE {seed} > 0), {name}_out AS (SELECT {a} AS host, sum(n) AS total FROM edges GROUP BY 1), "
        f"{name} AS (SELECT 0 AS round, host, amount FROM {name}0 UNION ALL SELECT {name}.round + 1, e.{b}, 0.85 * sum({name}.amount * e.n / o.total) FROM {name} JOIN edges e ON e.{a} = {name}.host JOIN {name}_out o ON o.host = {name}.host WHERE {name}.round < 80 GROUP BY {name}.round, e.{b}), "
        f"{name}_rank AS (SELECT host, 0.15 * sum(amount) AS rank FROM {name} GROUP BY host)"
    )
    host = lambda url: f"translate(regexp_extract({url}, '^[^/?#]*', 0), '{UPPER}', '{UPPER.lower()}')"
    href = HREF.replace("'", "''")
    return f"""
WITH RECURSIVE rules(verdict, h, p) AS (VALUES {rules}),
cut AS (SELECT row_number() OVER () AS id, page_id, html, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
loc AS (SELECT id, page_id, html, {host("rest")} AS host, regexp_extract(regexp_extract(rest, '^[^?#]*', 0), '/.*$', 0, 's') AS path FROM cut),
fit AS (SELECT id, first(h || p ORDER BY length(h || p) DESC) AS rule, first(verdict ORDER BY length(h || p) DESC) AS by_rule FROM loc JOIN rules ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p) GROUP BY id),
judged AS (SELECT loc.*, rule, by_rule FROM loc LEFT JOIN fit USING (id)),
hosts AS (SELECT host, (count(*) FILTER (WHERE by_rule = 'allow'))::DOUBLE / count(*) AS good, (count(*) FILTER (WHERE by_rule = 'block'))::DOUBLE / count(*) AS bad FROM judged WHERE host <> '' GROUP BY host),
links AS (SELECT host AS src, unnest(regexp_extract_all(html, '{href}', 1)) AS target FROM loc),
edges AS (SELECT src, dst, count(*) AS n FROM (SELECT src, {host("regexp_replace(target, '^[^/]*//', '')")} AS dst FROM links) WHERE src <> '' AND dst <> '' AND src <> dst GROUP BY ALL),
{moved("trust", "good", "src", "dst")}, {moved("doubt", "bad", "dst", "src")}
SELECT page_id, host, path, rule, coalesce(by_rule, CASE WHEN coalesce(d.rank, 0) >= 0.1 * 0.15 AND coalesce(d.rank, 0) > coalesce(t.rank, 0) THEN 'block' ELSE 'allow' END) AS verdict
FROM judged LEFT JOIN trust_rank t USING (host) LEFT JOIN doubt_rank d USING (host)
"""


ORACLE = _oracle()
