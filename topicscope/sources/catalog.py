"""A catalog is a set of named lazy tables; nothing is scanned until a method needs values."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

GIVEN = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
STAR = GIVEN[:7]


def family(kind: T.DataType) -> str:
    """The class of a type: integer, decimal, textual, date, boolean or unsupported."""
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return "integer"
    if isinstance(kind, (T.FloatType, T.DoubleType, T.DecimalType)):
        return "decimal"
    if isinstance(kind, (T.StringType, T.CharType, T.VarcharType)):
        return "textual"
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        return "date"
    return "boolean" if isinstance(kind, T.BooleanType) else "unsupported"


def canonical(value: Column, kind: str) -> Column:
    """The text by which values of one class are compared; null where there is no value.

    A decimal is its digits to the sixth place where that is all of it, so 2, 2.0 and 2.00 are one value; any other (1e33, 1e-9, infinity, not a
    number) has the text of its double.
    """
    if kind == "integer":
        return value.cast("bigint").cast("string")
    if kind == "decimal":
        double = value.cast("double")
        short = (double + F.lit(0.0)).try_cast("decimal(38,6)")  # -0.0 becomes 0
        return F.when(value.isNotNull(), F.when(short.cast("double") == double, short.cast("string")).otherwise(double.cast("string")))
    if kind == "textual":
        return F.lower(F.trim(value))
    if kind == "date":
        return F.date_format(value.cast("timestamp_ntz"), "yyyy-MM-dd HH:mm:ss.SSSSSS")
    return value.cast("string")


@dataclass(frozen=True)
class Attribute:
    """A column of a table; ``id`` is its place in the catalog."""

    id: int
    table: str
    name: str
    family: str


@dataclass
class Catalog:
    """Tables by name, in order."""

    spark: SparkSession
    tables: dict[str, DataFrame] = field(default_factory=dict)
    #: What has been written once for all methods, by name; see ``operators.profile.value_counts``.
    held: dict[str, DataFrame] = field(default_factory=dict, repr=False, compare=False)

    @classmethod
    def from_parquet(cls, spark: SparkSession, folder: str, names: Iterable[str] = GIVEN) -> Catalog:
        return cls(spark, {n: spark.read.parquet(f"{folder}/{n}.parquet") for n in names})

    @classmethod
    def from_database(cls, spark: SparkSession, database: str) -> Catalog:
        """All tables of a database that the session knows."""
        return cls(spark, {t.name: spark.table(f"{database}.{t.name}") for t in spark.catalog.listTables(database)})

    @classmethod
    def from_jdbc(cls, spark: SparkSession, url: str, names: Iterable[str], **options: str) -> Catalog:
        """Tables of a database server; ``options`` go to the reader."""
        return cls(spark, {n: spark.read.format("jdbc").options(url=url, dbtable=n, **options).load() for n in names})

    def attributes(self) -> list[Attribute]:
        found = [(t, f.name, family(f.dataType)) for t, df in self.tables.items() for f in df.schema.fields]
        return [Attribute(i, *x) for i, x in enumerate(found)]

    def schema_rows(self) -> DataFrame:
        """tab, col, position, type, family: read from metadata alone."""
        rows = [(t, f.name, i, f.dataType.simpleString(), family(f.dataType)) for t, df in self.tables.items() for i, f in enumerate(df.schema.fields)]
        return self.spark.createDataFrame(rows, "tab string, col string, position int, type string, family string")

    def __iter__(self) -> Iterator[str]:
        return iter(self.tables)

    def __len__(self) -> int:
        return len(self.tables)


#: The cuts of ``cat_split``: source -> {cut: columns}.
CUTS: dict[str, dict[str, tuple[str, ...]]] = {
    "region": {"region": ("r_regionkey", "r_name")},
    "nation": {"nation": ("n_nationkey", "n_name", "n_regionkey")},
    "customer": {f"customer_{n}": ("c_custkey", c) for n, c in (("contact", "c_name"), ("account", "c_acctbal"), ("segment", "c_mktsegment"), ("location", "c_nationkey"))},
    "supplier": {f"supplier_{n}": ("s_suppkey", c) for n, c in (("contact", "s_name"), ("account", "s_acctbal"), ("location", "s_nationkey"))},
    "part": {f"part_{n}": ("p_partkey", c) for n, c in (("name", "p_name"), ("brand", "p_brand"), ("type", "p_type"), ("size", "p_size"), ("price", "p_retailprice"))},
    "orders": {f"order_{n}": ("o_orderkey", c) for n, c in (("header", "o_custkey"), ("status", "o_orderstatus"), ("price", "o_totalprice"), ("date", "o_orderdate"), ("priority", "o_orderpriority"))},
    "lineitem": {
        "lineitem_link": ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"),
        "lineitem_price": ("l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax"),
        "lineitem_ship": ("l_orderkey", "l_linenumber", "l_shipdate"),
        "lineitem_status": ("l_orderkey", "l_linenumber", "l_returnflag", "l_linestatus"),
    },
    "events": {f"event_{n}": ("event_id", c) for n, c in (("header", "ts"), ("type", "event_type"), ("value", "value"), ("props", "props"), ("user", "user_id"))},
    "documents": {f"document_{n}": ("doc_id", c) for n, c in (("text", "text"), ("lang", "lang"), ("source", "source"), ("size", "n_chars"))},
    "labels": {f"label_{n}": ("doc_id", n) for n in ("quality", "toxic")},
    "embeddings": {f"embedding_{n}": ("vec_id", c) for n, c in (("vector", "embedding"), ("label", "label"))},
    "pages": {f"page_{n}": ("page_id", n) for n in ("url", "html")},
    "benchmark": {"benchmark": ("item_id", "text")},
    "conversations": {"conversation": ("conv_id",), "conversation_turn": ("conv_id", "turn", "text"), "conversation_role": ("conv_id", "turn", "role")},
}
#: Columns that the catalog of generic names calls <initial>_id.
KEYS = {"region": ("r_regionkey",), "nation": ("n_nationkey", "n_regionkey"), "customer": ("c_custkey", "c_nationkey"), "supplier": ("s_suppkey", "s_nationkey"), "part": ("p_partkey",), "orders": ("o_orderkey", "o_custkey"), "lineitem": ("l_orderkey", "l_partkey", "l_suppkey")}


def derived(spark: SparkSession, folder: str, which: str) -> Catalog:
    """One of the catalogs of the fixtures, as lazy views of the given tables."""
    full = Catalog.from_parquet(spark, folder, GIVEN if which in ("cat_all", "cat_split", "cat_abbrev") else STAR)
    t = full.tables
    if which in ("cat_core", "cat_all"):
        return full
    if which == "cat_split":
        parts = {n: t[s].select(*cols).distinct() if n == "conversation" else t[s].select(*cols) for s, cuts in CUTS.items() for n, cols in cuts.items()}
        return Catalog(spark, parts)
    if which == "cat_generic":
        return Catalog(spark, {n: df.withColumnsRenamed({k: f"{n[0]}_id" + (str(i) if i else "") for i, k in enumerate(KEYS[n])}) for n, df in t.items()})
    if which == "cat_audit":
        def stamped(df: DataFrame) -> DataFrame:
            day = F.pmod(F.xxhash64(df.columns[0]), F.lit(400)).cast("int")
            return df.withColumn("create_dt", F.date_add(F.lit("2024-01-01").cast("date"), day)).withColumn("del_dt", F.date_add(F.lit("2024-01-01").cast("date"), day + 7))

        return Catalog(spark, {n: stamped(df) for n, df in t.items()})
    if which == "cat_abbrev":
        return Catalog(spark, {abbreviated(n): df.withColumnsRenamed(abbreviations(df.columns)) for n, df in t.items()})
    if which == "cat_nulls":
        gap = lambda c: F.when(F.pmod(F.xxhash64(c, F.lit(1)), F.lit(10)) != 0, F.col(c))
        return Catalog(spark, {n: df.withColumns({c: gap(c) for c in KEYS[n][n != "lineitem" :] if c in df.columns}) for n, df in t.items()})
    if which == "cat_empty":
        return Catalog(spark, {**t, "vacant": t["region"].limit(0), "region": t["region"].withColumn("r_nothing", F.lit(None).cast("string"))})
    raise ValueError(f"unknown catalog {which}")


def abbreviated(name: str) -> str:
    """Each word cut to its first three consonants (or letters, where it has fewer).

    >>> abbreviated("customer_name")
    'cst_nm'
    """
    def short(word: str) -> str:
        rest = [x for x in word if x not in "aeiou"]
        return "".join(rest[:3]) or word[:3]

    return "_".join(short(w) if w else "" for w in name.split("_"))


def abbreviations(names: Iterable[str]) -> dict[str, str]:
    """The abbreviated names of a table's columns; a name that is taken gets a number.

    >>> abbreviations(["orderdate", "orderstatus", "total"])
    {'orderdate': 'rdr', 'orderstatus': 'rdr2', 'total': 'ttl'}
    """
    out: dict[str, str] = {}
    for n in names:
        short = abbreviated(n)
        k = 1
        while (f"{short}{k}" if k > 1 else short) in out.values():
            k += 1
        out[n] = f"{short}{k}" if k > 1 else short
    return out
