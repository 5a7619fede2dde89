"""Exact duplicates through an extendible-hash index kept on shared files, in DataFrame operations only.

1. *Probe file*: one narrow row per document - its 64-bit key (hash of the normalised text) and the
   text's SHA-256 - is written to the shared folder; it never holds texts.
2. *Directory*: different keys are counted by their leading ``bits``. Starting from one bucket, the directory doubles while a
   bucket is overfull; cells that need no split share a bucket. A cell that is still overfull after ``bits`` bits
   has a directory of its own, doubled as often as its keys need it: 2**bits rows (first bucket, further bits) say where
   every key lies, and the number of buckets grows with the number of texts, without a limit.
3. *Bytes*: rows are grouped by owner, bucket, key and the bytes of the normalised text. They are pre-aggregated where
   they are read, so a hot group of copies leaves each task as one row.
4. *Owners*: an owner has a run of at most ``per_owner`` neighbouring buckets, that is a range of keys. It chains the entries of
   equal keys and other bytes, and writes its part of the index, sorted by key, to the shared folder.
5. Each document finds its entry by key and, within the key's chain, by digest. Entries of large groups go to all tasks (fewer
   than 10,000 entries can be large), the others are looked up in a shuffle.

Defined results: null text counts as empty; empty texts are equal to each other; a row that repeats a
document's id and text is a member of the same group (``keep_duplicates`` keeps one row of it); null ids
never become ``keep_id`` unless the whole group has none; an empty table gives no rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WHITE, join_split, text_or_empty, written


def normalised(text: Column) -> Column:
    """Each run of white space becomes one space."""
    return F.regexp_replace(text, WHITE, " ")


def build_directory(counts: dict[int, int], bits: int, capacity: int) -> tuple[list[int], int]:
    """The bucket of each of 2**bits cells and the global depth: overfull buckets are split by their next bit.

    >>> build_directory({0: 5, 1: 1, 2: 1, 3: 1}, 2, 4)
    ([0, 1, 2, 2], 2)
    """
    cells = 1 << bits
    held = [0] * (cells + 1)
    for cell in range(cells):
        held[cell + 1] = held[cell] + counts.get(cell, 0)
    bucket_of, depth_of_all, buckets = [0] * cells, 0, 0
    todo = [(0, cells, 0)]
    while todo:
        low, high, depth = todo.pop()
        if held[high] - held[low] > capacity and depth < bits:
            middle = (low + high) // 2
            todo += [(middle, high, depth + 1), (low, middle, depth + 1)]
            continue
        bucket_of[low:high] = [buckets] * (high - low)
        buckets, depth_of_all = buckets + 1, max(depth_of_all, depth)
    return bucket_of, depth_of_all


def directory_of(counts: dict[int, int], bits: int, capacity: int) -> list[tuple[int, int, int]]:
    """(cell, its first bucket, further bits) for each of 2**bits cells.

    >>> directory_of({0: 5, 1: 1, 2: 1, 3: 1}, 2, 2)
    [(0, 0, 2), (1, 4, 0), (2, 5, 0), (3, 5, 0)]
    """
    shared, _ = build_directory(counts, bits, capacity)
    out, shift = [], 0
    for cell, bucket in enumerate(shared):
        further = max(0, math.ceil(math.log2(max(1, counts.get(cell, 0)) / capacity)))
        out.append((cell, bucket + shift, min(further, 63 - bits)))
        shift += (1 << out[-1][2]) - 1  # a cell with further bits has a bucket to itself
    return out


def hash_index(docs: DataFrame, bits: int = 12, capacity: int = 4096, owners: int | None = None, per_owner: int = 64) -> tuple[DataFrame, DataFrame]:
    """The probe file (doc_id, key, sha) and the index (owner, bucket, key, chain, sha, keep_id, group_size).

    If ``owners`` is not given, there are as many as shuffle partitions in the session, or more where these would have more than
    ``per_owner`` buckets each; never more than there are buckets.
    """
    spark = docs.sparkSession
    cell_of = F.shiftrightunsigned("key", 64 - bits).cast("int")
    texts = docs.select("doc_id", normalised(text_or_empty()).alias("body"))
    probe = written(texts.select("doc_id", F.xxhash64("body").alias("key"), F.sha2("body", 256).alias("sha")), "probe")
    counts = {r["cell"]: r["n"] for r in probe.groupBy(cell_of.alias("cell")).agg(F.approx_count_distinct("key").alias("n")).collect()}  # 2**bits sums
    table = directory_of(counts, bits, capacity)
    buckets = table[-1][1] + (1 << table[-1][2])
    owners = min(buckets, owners or max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-buckets // per_owner)))
    directory = F.broadcast(spark.createDataFrame(table, "cell int, first long, further int"))  # 2**bits rows
    inside = F.when(F.col("further") > 0, F.call_function("shiftrightunsigned", F.shiftleft("key", bits), F.lit(64) - F.col("further"))).otherwise(F.lit(0))
    entries = (
        texts.select("doc_id", "body", F.xxhash64("body").alias("key")).withColumn("cell", cell_of).join(directory, "cell")
        .withColumn("bucket", F.col("first") + inside).withColumn("owner", F.floor(F.col("bucket") * owners / buckets).cast("int"))
        .groupBy("owner", "bucket", "key", "body").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
        .select("owner", "bucket", "key", F.sha2("body", 256).alias("sha"), "keep_id", "group_size")
    )
    owned = entries.repartition(owners, "owner").withColumn("chain", F.row_number().over(Window.partitionBy("owner", "key").orderBy("keep_id", "sha")))
    return probe, written(owned.sortWithinPartitions("owner", "key", "chain"), "index")


def exact_duplicates(docs: DataFrame, **settings: int) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    probe, index = hash_index(docs, **settings)
    entries = index.select("key", "sha", "keep_id", "group_size", F.col("group_size").alias("copies"))
    found = join_split(probe, entries, ["key", "sha"], "copies", probe.count())
    return found.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.col("sha").alias("text_sha256"))


def keep_duplicates(docs: DataFrame, **settings: int) -> DataFrame:
    """The rows of ``docs`` (all columns) that stay: of equal texts the row with the smallest id, once.

    Rows are told apart by id, key and digest, so rows of other texts that share an id, or have none, all stay.
    """
    _, index = hash_index(docs, **settings)
    names = ["__id", "__key", "__sha"]
    kept = index.select(_id("keep_id").alias("__id"), F.col("key").alias("__key"), F.col("sha").alias("__sha"))
    body = normalised(text_or_empty())
    own = docs.withColumns({"__id": _id("doc_id"), "__key": F.xxhash64(body), "__sha": F.sha2(body, 256)})
    return own.join(kept, names, "left_semi").dropDuplicates(names).select(*docs.columns)


def _id(column: str) -> Column:
    return F.coalesce(F.col(column).cast("long"), F.lit(-(1 << 63)))


ORACLE = r"""
WITH t AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS body FROM documents),
g AS (SELECT body, min(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY body)
SELECT t.doc_id, g.keep_id, g.group_size, t.doc_id = g.keep_id AS kept, sha256(t.body) AS text_sha256
FROM t JOIN g ON t.body = g.body
"""
