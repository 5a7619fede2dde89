"""Column profiles, keys, samples and value sets of a catalog."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.catalog import Attribute, Catalog, canonical
from ..sources.shared import kept

PROFILE = ("tab", "col", "family", "n_rows", "n_nulls", "n_distinct", "lo", "hi", "avg_len")


def _united(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def _plain(a: Attribute) -> Column:
    return canonical(F.col(f"`{a.name}`"), a.family)


def _ends(a: Attribute, end: Column) -> Column:
    if a.family in ("integer", "decimal"):
        double = end.cast("double")
        return F.coalesce(double.try_cast("decimal(38,6)").cast("string"), double.cast("string"))
    return canonical(end, a.family) if a.family != "unsupported" else end.cast("string")


def profile_columns(catalog: Catalog, exact: bool = False) -> DataFrame:
    """A row for each column: rows, nulls, distinct values, least, greatest, mean length.

    One aggregate per table holds all its columns, so each table is scanned once; the tables' one-row results are
    unpivoted and united into one plan. Distinct counts are sketches unless ``exact``; exact ones come from the catalog's written
    ``value_counts``. Columns of unsupported types have rows and nulls only.
    """
    frames = []
    for table, df in catalog.tables.items():
        own = [a for a in catalog.attributes() if a.table == table]
        parts = [F.count(F.lit(1)).alias("n")]
        for i, a in enumerate(own):
            text, raw = _plain(a) if a.family != "unsupported" else F.lit(None).cast("string"), F.col(f"`{a.name}`")
            least, most = (F.min(raw), F.max(raw)) if a.family != "unsupported" else (F.lit(None), F.lit(None))
            distinct = F.lit(None).cast("long") if exact else F.approx_count_distinct(text)
            parts.append(
                F.struct(
                    F.lit(a.name).alias("col"), F.lit(a.family).alias("family"), (F.count(F.lit(1)) - F.count(raw)).alias("n_nulls"), distinct.alias("n_distinct"),
                    _ends(a, least).alias("lo"), _ends(a, most).alias("hi"), F.avg(F.length(text)).alias("avg_len"),
                ).alias(f"c{i}")
            )
        one = df.agg(*parts)
        frames.append(one.select(F.lit(table).alias("tab"), F.col("n").alias("n_rows"), F.explode(F.array(*[F.col(f"c{i}") for i in range(len(own))])).alias("c")).select("tab", "c.col", "c.family", "n_rows", "c.n_nulls", "c.n_distinct", "c.lo", "c.hi", "c.avg_len"))
    out = _united(frames)
    if exact:
        sizes = column_counts(catalog).select("tab", "col", F.col("n_distinct").alias("exact_n"))
        out = out.join(F.broadcast(sizes), ["tab", "col"], "left").withColumn("n_distinct", F.when(F.col("family") != "unsupported", F.col("exact_n"))).select(*PROFILE)
    return out


def value_counts(catalog: Catalog) -> DataFrame:
    """cid, family, h, n: the different non-null values of each column as 64-bit hashes of their canonical text, and their rows.

    Each table is scanned once, and only once for all methods: the result is written to the shared folder and held by the
    catalog. Rows are summed before the shuffle as well as after it. A row with h null and cid -1 - i counts the rows of the i-th table.
    """
    if "value_counts" not in catalog.held:
        frames = []
        for i, (table, df) in enumerate(catalog.tables.items()):
            own = [a for a in catalog.attributes() if a.table == table and a.family != "unsupported"]
            cells = [F.struct(F.lit(a.id).alias("cid"), F.lit(a.family).alias("family"), F.xxhash64(v).alias("h"), v.isNotNull().alias("is")) for a in own for v in (_plain(a),)]
            rows = F.struct(F.lit(-1 - i).alias("cid"), F.lit("rows").alias("family"), F.lit(None).cast("long").alias("h"), F.lit(True).alias("is"))
            frames.append(df.select(F.explode(F.array(rows, *cells)).alias("x")).where("x.is").select("x.cid", "x.family", "x.h"))
        counted = _united(frames).groupBy("cid", "family", "h").agg(F.count("*").alias("n"))
        catalog.held["value_counts"] = kept(counted, "values")
    return catalog.held["value_counts"]


def value_sets(catalog: Catalog, names: set[tuple[str, str]] | None = None) -> DataFrame:
    """cid, family, h: the values of each column (of those in ``names``), once each; read from ``value_counts``."""
    sets = value_counts(catalog).where("cid >= 0").select("cid", "family", "h")
    return sets if names is None else sets.where(F.col("cid").isin([a.id for a in catalog.attributes() if (a.table, a.name) in names]))


def column_counts(catalog: Catalog) -> DataFrame:
    """tab, col, family, n_rows, n_nulls, n_distinct of the columns with values of a supported type; read from ``value_counts``."""
    if "column_counts" not in catalog.held:
        place = {t: -1 - i for i, t in enumerate(catalog.tables)}
        names = catalog.spark.createDataFrame([(a.id, place[a.table], a.table, a.name, a.family) for a in catalog.attributes() if a.family != "unsupported"], "cid int, rid int, tab string, col string, family string")
        sums = value_counts(catalog).groupBy("cid").agg(F.count("*").alias("k"), F.sum("n").alias("n"))
        found = {r["cid"]: (r["k"], r["n"]) for r in sums.collect()}  # a row per column and table
        sizes = catalog.spark.createDataFrame([(c, k, n) for c, (k, n) in found.items()], "cid int, k long, n long")
        own, rows = sizes.toDF("cid", "k", "filled"), sizes.select(F.col("cid").alias("rid"), F.col("n").alias("all"))
        zero = lambda c: F.coalesce(c, F.lit(0).cast("long"))
        catalog.held["column_counts"] = names.join(F.broadcast(own), "cid", "left").join(F.broadcast(rows), "rid", "left").select(
            "tab", "col", "family", zero(F.col("all")).alias("n_rows"), (zero(F.col("all")) - zero(F.col("filled"))).alias("n_nulls"), zero(F.col("k")).alias("n_distinct"))
    return catalog.held["column_counts"]


def sampled_sets(catalog: Catalog, k: int = 4000, mode: str = "coordinated") -> DataFrame:
    """Value sets of samples of at most ``k`` values of each column (see ``sample_values``), in the form of ``value_sets``; written once."""
    name = f"sample_{mode}_{k}"
    if name not in catalog.held:
        ids = F.broadcast(catalog.spark.createDataFrame([(a.id, a.table, a.name, a.family) for a in catalog.attributes()], "cid int, tab string, col string, family string"))
        catalog.held[name] = kept(sample_values(catalog, k, mode).join(ids, ["tab", "col"]).select("cid", "family", F.xxhash64("v").alias("h")), "sample")
    return catalog.held[name]


def column_sizes(sets: DataFrame) -> DataFrame:
    return sets.groupBy("cid").agg(F.count("*").alias("size"))


def column_overlaps(sets: DataFrame) -> DataFrame:
    """c1, c2, shared: how many values two columns have in common, for all pairs at once (c1 < c2).

    Values are grouped to the set of columns that hold them - at most as many as the catalog has columns - and equal column
    sets are counted before any pair is made, so a value held by many columns costs one row.
    """
    holders = sets.groupBy("family", "h").agg(F.sort_array(F.collect_set("cid")).alias("cids")).where(F.size("cids") > 1)
    kinds = holders.groupBy("cids").agg(F.count("*").alias("n"))
    one = kinds.select("cids", "n", F.posexplode("cids").alias("at", "c1"))
    pairs = one.select("n", "c1", F.explode(F.slice("cids", F.col("at") + 2, F.size("cids"))).alias("c2"))
    return pairs.groupBy("c1", "c2").agg(F.sum("n").alias("shared"))


def find_keys(profile: DataFrame, least_rows: int = 1, most_nulls: int = 0) -> DataFrame:
    """tab, col: columns whose values are all there and all different."""
    return profile.where((F.col("n_rows") >= least_rows) & (F.col("n_nulls") <= most_nulls) & (F.col("n_distinct") == F.col("n_rows"))).select("tab", "col", "family", "n_rows")


def find_composite_keys(df: DataFrame, most_columns: int = 3, exclude: tuple[str, ...] = (), at_once: int = 16, tried: int = 20_000) -> list[tuple[str, ...]]:
    """Minimal column sets that identify rows, narrow ones first. A set with a null in some row is no key.

    A set that does not tell ``tried`` rows apart is no key, so most sets are refuted by hashes of these rows alone. The others are
    sketched, ``at_once`` in one aggregate over the table; those whose sketch is near the number of rows are counted exactly, each by a
    sum of its own over rows that are made different before the shuffle. So no row is ever repeated for many sets.
    """
    columns = [f.name for f in df.schema.fields if f.name not in exclude and f.dataType.simpleString() not in ("map",)]
    own = lambda x: F.when(F.col(f"`{x}`").isNotNull(), F.xxhash64(F.col(f"`{x}`")))
    whole = lambda c: F.when(reduce(Column.__and__, [F.col(f"`{x}`").isNotNull() for x in c]), F.xxhash64(*[F.col(f"`{x}`") for x in c]))
    some = df.select(*[own(c).alias(f"c{i}") for i, c in enumerate(columns)]).limit(tried).toPandas()
    few = {c: some[f"c{i}"].to_numpy(dtype="int64") for i, c in enumerate(columns) if not some[f"c{i}"].isna().any()}
    n, found = df.count(), []
    if not n:
        return []

    def tells_apart(c: tuple[str, ...]) -> bool:
        mixed = np.zeros(len(some), np.int64)
        for x in c:
            mixed = (mixed ^ few[x]) * np.int64(0x5851F42D4C957F2D)
            mixed ^= mixed >> np.int64(29)
        return len(np.unique(mixed)) == len(mixed)

    for width in range(1, most_columns + 1):
        open_ = [c for c in combinations([x for x in columns if x in few], width) if not any(set(k) <= set(c) for k in found) and tells_apart(c)]
        likely = []
        for at in range(0, len(open_), at_once):
            part = open_[at : at + at_once]
            row = df.agg(*[F.approx_count_distinct(whole(c)).alias(f"c{i}") for i, c in enumerate(part)]).first()
            likely += [c for i, c in enumerate(part) if row[f"c{i}"] >= 0.75 * n]
        found += [c for c in likely if df.select(whole(c).alias("k")).where("k is not null").distinct().count() == n]
    return found


def sample_values(catalog: Catalog, k: int = 4000, mode: str = "coordinated", seed: int = 11) -> DataFrame:
    """tab, col, v: at most ``k`` values of each column.

    ``coordinated`` keeps the k values of smallest hash: its sample of a column is the same wherever it is taken, and values below a hash are in
    all samples that reach it. A subset with fewer values than its superset reaches beyond the superset's sample, so an inclusion may be missed on
    samples. ``reservoir`` keeps k different values by a hash that differs from column to column; ``bernoulli`` keeps
    each value with the chance that gives k on average. Ranks are taken per column in 64 parts first, so no column is sorted in one task.
    """
    if mode not in ("coordinated", "reservoir", "bernoulli"):
        raise ValueError(f"unknown mode {mode}")
    frames = []
    for table, df in catalog.tables.items():
        own = [a for a in catalog.attributes() if a.table == table and a.family != "unsupported"]
        if own:
            cells = F.explode(F.array(*[F.struct(F.lit(a.name).alias("col"), _plain(a).alias("v")) for a in own])).alias("x")
            frames.append(df.select(F.lit(table).alias("tab"), cells).select("tab", "x.col", "x.v").where("v is not null"))
    values = _united(frames).distinct()
    if mode == "bernoulli":
        sizes = values.groupBy("tab", "col").agg(F.count("*").alias("n"))
        chance = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), "v")), 1, 13), 16, 10).cast("double") / float(1 << 52)
        return values.join(F.broadcast(sizes), ["tab", "col"]).where(chance < k / F.col("n")).select("tab", "col", "v")
    rank = F.md5("v") if mode == "coordinated" else F.md5(F.concat_ws("|", F.lit(str(seed)), "tab", "col", "v"))
    ranked = values.withColumn("r", rank)
    near = Window.partitionBy("tab", "col", F.substring("r", 1, 1), F.substring("r", 32, 1)).orderBy("r")
    first = ranked.withColumn("i", F.row_number().over(near)).where(F.col("i") <= k).drop("i")
    return first.withColumn("i", F.row_number().over(Window.partitionBy("tab", "col").orderBy("r"))).where(F.col("i") <= k).select("tab", "col", "v")


def sketch_columns(catalog: Catalog, lg_k: int = 12) -> DataFrame:
    """tab, col, cid, family, sketch: a mergeable sketch of each column's values, all of a table in one scan."""
    frames = []
    for table, df in catalog.tables.items():
        own = [a for a in catalog.attributes() if a.table == table and a.family != "unsupported"]
        if own:
            one = df.agg(*[F.theta_sketch_agg(_plain(a), lg_k).alias(f"c{a.id}") for a in own])
            cells = F.explode(F.array(*[F.struct(F.lit(a.name).alias("col"), F.lit(a.id).alias("cid"), F.lit(a.family).alias("family"), F.col(f"c{a.id}").alias("sketch")) for a in own])).alias("x")
            frames.append(one.select(F.lit(table).alias("tab"), cells).select("tab", "x.col", "x.cid", "x.family", "x.sketch"))
    return _united(frames)


def mask_columns(profile: DataFrame, rules: tuple[str, ...] = ("audit_time", "dense_surrogate")) -> DataFrame:
    """tab, col, reason: columns that look alike without meaning the same.

    ``dense_surrogate``: integers 0 .. k-1 or 1 .. k without gaps; ``audit_time``: date columns named in every table.
    """
    parts = []
    if "dense_surrogate" in rules:
        n, low, high = F.col("n_distinct"), F.col("lo").cast("double"), F.col("hi").cast("double")
        dense = (F.col("family") == "integer") & (low.isin(0.0, 1.0)) & (high - low == n - 1)
        parts.append(profile.where(dense).select("tab", "col", F.lit("dense_surrogate").alias("reason")))
    if "audit_time" in rules:
        dates = profile.where("family = 'date'")
        common = dates.groupBy("col").agg(F.count_distinct("tab").alias("n")).where("n > 1").select("col")
        parts.append(dates.join(common, "col", "left_semi").select("tab", "col", F.lit("audit_time").alias("reason")))
    return _united(parts)


def database_profile(profile: DataFrame) -> DataFrame:
    """One row: tables, columns, rows, and columns by class."""
    rows = profile.groupBy("tab").agg(F.max("n_rows").alias("n")).agg(F.count("*").alias("n_tables"), F.sum("n").alias("n_rows"))
    count = lambda *k: F.count_if(F.col("family").isin(*k))
    kinds = profile.agg(F.count("*").alias("n_columns"), count("integer", "decimal").alias("numerical"), count("textual").alias("textual"), count("date").alias("date_time"), count("boolean", "unsupported").alias("other"))
    return rows.crossJoin(kinds)  # one row each
