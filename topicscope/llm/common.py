"""What the operators share: reading tables, the shared scratch folder, hashing into (0, 1), connected components."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space as the contracts state it: space and the controls 9 to 13.
WHITE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """The named columns of a table; other columns are neither read nor able to clash."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def text_or_empty(column: str = "text") -> Column:
    return F.coalesce(F.col(column), F.lit(""))


def give_back() -> None:
    """Returns a worker's free memory to the system, where the C library can; idle workers then hold little between stages."""
    gc.collect()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share: the session's ``spark.checkpoint.dir``.

    Where none is set, a temporary folder serves a session whose executors are threads of this machine, as in tests;
    on a cluster it would be another folder on each machine, so there an error is raised.
    """
    known = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not known:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        known = tempfile.mkdtemp(prefix="llm-checkpoints-")
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(known)
    return known


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder, read again: cuts the lineage and survives lost executors."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm_path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
    jvm_path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).deleteOnExit(jvm_path)  # kept as long as the driver
    return df.sparkSession.read.schema(df.schema).parquet(path)


def uniform(seed: int, *columns: str | Column) -> Column:
    """A repeatable number in the open interval (0, 1) from the hash of ``columns``."""
    bits = F.shiftrightunsigned(F.xxhash64(F.lit(seed), *columns), 12)
    return (bits.cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))


def crc_remainder(column: str, modulus: int) -> Column:
    """crc32 of the id written as text, modulo ``modulus``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % F.lit(modulus)


def most_frequent(counts: DataFrame, n: str, most: int) -> DataFrame:
    """The rows of the highest counts (column ``n``, positive), ``most`` at most.

    Counts are dealt into 32 classes per power of two; the least class that still fits is the threshold. So the driver
    receives a few thousand sums and then no more than ``most`` rows, however many tasks there are.
    """
    level = F.floor(F.log2(n) * 32).cast("int")
    room, least = most, 1 << 30
    for r in sorted(counts.groupBy(level.alias("level")).agg(F.count("*").alias("k")).collect(), key=lambda r: -r["level"]):
        if r["k"] > room:
            break
        room, least = room - r["k"], r["level"]
    return counts.where(level >= least)


#: A key with more than one in so many of all rows is hot; no table has more hot keys than this.
HOT_KEYS = 10_000


def join_split(left: DataFrame, right: DataFrame, keys: list[str], weight: str, total: int, how: str = "inner") -> DataFrame:
    """``left`` joined to ``right``, whose keys are unique and which says in ``weight`` how many rows of ``left`` a key has.

    Of ``total`` rows, fewer than ``HOT_KEYS`` keys can have more than one in ``HOT_KEYS``; these are sent to all tasks and
    joined where ``left`` is read. All other keys are joined in a shuffle, in which no key has more than that share. ``left`` is read
    twice, so it should be a written table. ``weight`` is dropped; ``how`` is inner or left. Null keys meet nothing.
    """
    hot, cold = right.where(F.col(weight) * HOT_KEYS > total).drop(weight), right.where(F.col(weight) * HOT_KEYS <= total).drop(weight)
    met = left.join(F.broadcast(hot), keys)
    return met.unionByName(left.join(F.broadcast(hot.select(*keys)), keys, "left_anti").join(cold, keys, how))


def components(edges: DataFrame) -> DataFrame:
    """``node, root``: the smallest node of each connected component of ``edges`` (``a``, ``b``, both long).

    Alternates two contractions that only ever link a node to a smaller node of its own neighbourhood, until nothing
    changes; a path of length n shrinks in O(log n) rounds. Each round is written to the shared folder. A hub's links are
    joined where they are read (``join_split``). Nodes without an edge to another node are not listed.
    """
    links = written(edges.where("a <> b").select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).distinct(), "links")
    before = None
    while True:
        both = written(links.select(F.col("hi").alias("n"), F.col("lo").alias("m")).union(links.select(F.col("lo"), F.col("hi"))), "both")
        least = both.groupBy("n").agg(F.min("m").alias("m0"), F.count("*").alias("degree")).select("n", F.least("n", "m0").alias("m0"), "degree")
        # every larger neighbour goes to the smallest node of the neighbourhood
        large = written(join_split(both.where("m > n"), least, ["n"], "degree", both.count()).select(F.col("m").alias("hi"), F.col("m0").alias("lo")).distinct(), "large")
        down = large.groupBy("hi").agg(F.min("lo").alias("m0"), F.count("*").alias("degree"))
        joined = join_split(large, down, ["hi"], "degree", large.count())
        small = joined.select(F.explode(F.array(F.struct("hi", F.col("m0").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m0").alias("lo")))).alias("e")).select("e.*").where("hi > lo").distinct()
        links = written(small, "links")
        now = links.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    roots = links.groupBy("hi").agg(F.min("lo").alias("root")).select(F.col("hi").alias("node"), "root")
    return roots.union(links.select("lo", "lo").distinct()).groupBy("node").agg(F.min("root").alias("root"))
