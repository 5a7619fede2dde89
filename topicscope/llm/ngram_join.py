"""Similarity self-join on word n-grams: MinHash candidates, Bayesian pruning, exact verification.

Sets are the different runs of ``width`` words (words are what white space separates; a text with fewer words is one run).

1. Equal texts (white space aside) are one text with a number of copies; only texts are compared.
2. Each text gets ``bands * rows`` MinHash values. Texts that agree in a whole band share a bucket; buckets that
   hold the very same texts are kept once (in their first band). A pair counts in the first band it agrees in, only.
3. A bucket's texts are dealt into blocks; a task compares one pair of blocks, ``block`` texts with ``block`` texts at a time, so no
   group is ever gathered whole and no pair is ever written out. A text is sent once for each block, so blocks grow with the bucket
   (``blocks_of``): up to ``MOST_BLOCKS`` of them a text is sent that often at most, beyond that they are as large as a task can hold. The MinHash values are compared ``step`` at a time; with m of n equal and
   a flat prior, the similarity reaches the threshold with probability P(Binomial(n + 1, threshold) <= m), and the
   pair is dropped once that falls below ``tolerance``. All others are verified by their exact similarity.
4. A task returns a row for each text that has a link: how many texts and documents it is linked to, and one text that it
   is connected with. Sums give the numbers of links; connected components give the classes.

A pair at the threshold of 0.8 shares a band with probability 0.9999 at the default 30 bands of 6 rows.

Defined results: null and empty texts are equal texts without n-grams and link to nothing but each other as copies;
repeated rows are copies; ``class_id`` is the smallest id of the class (null only if all are null); an empty
table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WHITE, components, give_back, join_split, text_or_empty, written

_words: dict[str, int] = {}
_WORDS_HELD = 150_000
#: Blocks of a bucket while these suffice, and the texts and bytes of hashed word runs of a block beyond that.
MOST_BLOCKS, BLOCK_TEXTS, BLOCK_BYTES = 24, 16_384, 1 << 26


def shingles(text: str, width: int) -> np.ndarray:
    """The sorted hashes of the different word runs of a text.

    >>> len(shingles("a b c d e f", 5)), len(shingles("a b", 5)), len(shingles(" ", 5))
    (2, 1, 0)
    """
    if len(_words) > _WORDS_HELD:
        _words.clear()
    known, hashes = _words, []
    for w in text.split(" "):
        if w:
            h = known.get(w)
            if h is None:
                h = known[w] = xxhash.xxh64_intdigest(w)
            hashes.append(h)
    if not hashes:
        return np.empty(0, np.uint64)
    h = np.array(hashes, np.uint64)
    n = max(1, len(h) - width + 1)
    runs = np.full(n, min(width, len(h)), np.uint64)
    for i in range(min(width, len(h))):
        runs = (runs ^ h[i : i + n]) * np.uint64(0x9E3779B97F4A7C15)
        runs ^= runs >> np.uint64(29)
    return np.unique(runs)


@cache
def _factors(count: int) -> tuple[np.ndarray, np.ndarray]:
    made = np.random.default_rng(20_011)
    return (made.integers(1, 1 << 63, count, np.uint64) * np.uint64(2) + np.uint64(1))[:, None], made.integers(0, 1 << 63, count, np.uint64)[:, None]


def minhash(grams: np.ndarray, count: int) -> np.ndarray:
    """``count`` MinHash values of 32 bits."""
    a, b = _factors(count)
    least = np.full(count, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(grams), 1024):
        x = grams[None, at : at + 1024] * a
        x += b
        np.minimum(least, x.min(axis=1), out=least)
    return (least >> np.uint64(32)).astype(np.uint32)


def band_keys(signature: np.ndarray, bands: int) -> np.ndarray:
    """A 64-bit key for each band."""
    x = signature.reshape(*signature.shape[:-1], bands, -1).astype(np.uint64)
    key = np.full(x.shape[:-1], 1, np.uint64)
    for i in range(x.shape[-1]):
        key = (key ^ x[..., i]) * np.uint64(0xD6E8FEB86659FD93)
        key ^= key >> np.uint64(32)
    return key.view(np.int64)


@cache
def least_matches(step: int, count: int, threshold: float, tolerance: float) -> list[int]:
    """For ``step, 2 step, ..., count`` values: the fewest equal ones at which a pair may still reach the threshold."""
    found = []
    for n in range(step, count + 1, step):
        below, m = 0.0, -1
        while below < tolerance:
            m += 1
            below += math.comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
        found.append(m)
    return found


def linked_pairs(left: list, right: list, same: bool, band: int, bands: int, step: int, threshold: float, tolerance: float) -> tuple[np.ndarray, np.ndarray]:
    """Places of the linked pairs between two blocks; a block's items are (grams, signature)."""
    a, b = np.array([x[1] for x in left]), np.array([x[1] for x in right])
    ka, kb = band_keys(a, bands), band_keys(b, bands)
    open_ = ka[:, band][:, None] == kb[:, band][None, :]
    for earlier in range(band):
        open_ &= ka[:, earlier][:, None] != kb[:, earlier][None, :]
    if same:
        open_ &= np.triu(np.ones(open_.shape, bool), 1)
    i, j = np.nonzero(open_)
    matches = np.zeros(len(i), np.int32)
    for k, least in enumerate(least_matches(step, a.shape[1] // step * step, threshold, tolerance)):
        if not len(i):
            break
        at = slice(k * step, (k + 1) * step)
        for part in range(0, len(i), 65536):
            p = slice(part, part + 65536)
            matches[p] += (a[i[p], at] == b[j[p], at]).sum(axis=1)
        kept = matches >= least
        i, j, matches = i[kept], j[kept], matches[kept]
    if not len(i):
        return i, j
    sizes_b = np.array([len(x[0]) for x in right])
    good = np.zeros(len(i), bool)
    starts = np.searchsorted(i, np.arange(len(left) + 1))  # nonzero() lists rows in order
    for row in range(len(left)):
        at = slice(starts[row], starts[row + 1])
        others = j[at]
        if len(others):
            grams = left[row][0]
            met = np.concatenate([right[x][0] for x in others])
            place = np.minimum(np.searchsorted(grams, met), len(grams) - 1)
            shared = np.add.reduceat((grams[place] == met).astype(np.int64), np.cumsum([0, *sizes_b[others][:-1]]))
            good[at] = shared >= threshold * (len(grams) + sizes_b[others] - shared) - 1e-9
    return i[good], j[good]


def all_linked(left: list, right: list, same: bool, block: int, **settings) -> tuple[np.ndarray, np.ndarray]:
    """``linked_pairs`` of two blocks of any size, ``block`` items with ``block`` items at a time."""
    found = [(np.empty(0, np.int64), np.empty(0, np.int64))]
    for a in range(0, len(left), block):
        for b in range(a if same else 0, len(right), block):
            i, j = linked_pairs(left[a : a + block], right[b : b + block], same and a == b, **settings)
            found.append((i + a, j + b))
    return np.concatenate([i for i, _ in found]), np.concatenate([j for _, j in found])


def block_links(left: dict, right: dict, same: bool, **settings) -> list[tuple[int, int, int, int]]:
    """(text, linked documents, linked texts, a connected text) of two blocks; an item is (grams, signature, copies)."""
    if not left or not right:
        return []
    la, lb = sorted(left), sorted(right)
    i, j = all_linked([left[x] for x in la], [right[x] for x in lb], same, **settings)
    if not len(i):
        return []
    ids = np.array([*la, *([] if same else lb)], np.int64)
    copies = np.array([left[x][2] for x in la] + ([] if same else [right[x][2] for x in lb]), np.int64)
    j = j if same else j + len(la)
    docs = np.bincount(i, copies[j], len(ids)).astype(np.int64) + np.bincount(j, copies[i], len(ids)).astype(np.int64)
    texts = np.bincount(i, minlength=len(ids)) + np.bincount(j, minlength=len(ids))
    root = np.arange(len(ids))
    while True:  # least label of each connected part of these two blocks
        new = root.copy()
        np.minimum.at(new, i, root[j])
        np.minimum.at(new, j, root[i])
        new = new[new]
        if (new == root).all():
            break
        root = new
    at = np.flatnonzero(texts)
    return list(zip(ids[at].tolist(), docs[at].tolist(), texts[at].tolist(), ids[root[at]].tolist(), strict=True))


def _identity(body: Column) -> list[Column]:
    return [F.xxhash64(body).alias("h1"), F.xxhash64(F.lit(7), body).alias("h2")]


def _keyed(docs: DataFrame, width: int, bands: int, rows: int) -> DataFrame:
    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found, runs = [], []
            for text in batch.column(0):
                grams = shingles(text.as_py(), width)
                found.append(band_keys(minhash(grams, bands * rows), bands) if len(grams) else None)
                runs.append(len(grams))
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(runs, pa.int64()), pa.array(found, pa.list_(pa.int64()))], ["doc_id", "h1", "h2", "runs", "keys"])
        _words.clear()
        give_back()

    body = F.regexp_replace(text_or_empty(), WHITE, " ")
    return docs.select(body.alias("body"), F.col("doc_id").cast("long").alias("doc_id")).select("body", "doc_id", *_identity(F.col("body"))).mapInArrow(keys, "doc_id long, h1 long, h2 long, runs long, keys array<long>")


def _compared(shipped: DataFrame, width: int, bands: int, rows: int, step: int, threshold: float, tolerance: float, block: int) -> DataFrame:
    """Runs over the sorted rows of each pair of blocks; a task holds one pair at a time."""
    settings = {"bands": bands, "step": step, "threshold": threshold, "tolerance": tolerance, "block": block}

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, sides, out = None, ({}, {}), []

        def done() -> None:
            if now is not None:
                same = now[2] == now[3]
                out.extend(block_links(sides[0], sides[0] if same else sides[1], same, band=now[0], **settings))

        for batch in batches:
            names = [batch.column(i).to_pylist() for i in range(7)]
            for band, key, bi, bj, mine, text_id, copies, body in zip(*names, batch.column(7), strict=True):
                if (band, key, bi, bj) != now:
                    done()
                    now, sides = (band, key, bi, bj), ({}, {})
                side = sides[0 if mine == bi else 1]
                if text_id not in side:
                    grams = shingles(body.as_py(), width)
                    side[text_id] = (grams, minhash(grams, bands * rows), copies)
            if out:
                yield _links(out)
                out.clear()
        done()
        yield _links(out)
        _words.clear()
        give_back()

    return shipped.mapInArrow(compare, "text_id long, docs long, texts long, to_id long")


def _links(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [[]] * 4
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["text_id", "docs", "texts", "to_id"])


def blocks_of(block: int) -> Column:
    """The blocks of a bucket of ``n`` texts with ``runs`` word runs."""
    by_size = F.greatest(F.ceil(F.col("n") / BLOCK_TEXTS), F.ceil(F.col("runs") * 8 / BLOCK_BYTES))
    return F.greatest(F.lit(1), F.least(F.ceil(F.col("n") / block), F.lit(MOST_BLOCKS)), by_size).cast("int")


def classed_texts(
    docs: DataFrame, threshold: float = 0.8, width: int = 5, bands: int = 30, rows: int = 6, step: int = 20, tolerance: float = 1e-5, block: int = 256
) -> tuple[DataFrame, DataFrame]:
    """The documents' keys (doc_id, h1, h2), and per text its class, links, smallest id, and whether it stays for its class."""
    keyed = written(_keyed(docs, width, bands, rows), "keyed")
    texts = keyed.groupBy("h1", "h2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("runs").alias("runs"), F.first("keys").alias("keys"))
    texts = written(texts.withColumn("text_id", F.monotonically_increasing_id()), "texts")
    banded = texts.select("text_id", "runs", F.posexplode("keys").alias("band", "key"))
    mix = F.xxhash64("text_id")
    same = ["n", "x", "s", "lo", "hi", "runs"]
    buckets = banded.groupBy("band", "key").agg(F.count("*").alias("n"), F.bit_xor(mix).alias("x"), F.sum(F.shiftright(mix, 20)).alias("s"), F.min("text_id").alias("lo"), F.max("text_id").alias("hi"), F.sum("runs").alias("runs")).where("n > 1")
    once = written(buckets.groupBy(*same).agg(F.min(F.struct("band", "key")).alias("b")).select("b.band", "b.key", "n", blocks_of(block).alias("blocks")), "buckets")
    members = join_split(banded.select("text_id", "band", "key"), once, ["band", "key"], "n", bands * texts.count()).withColumn("mine", F.pmod(F.xxhash64("text_id", F.lit(3)), F.col("blocks")).cast("int"))
    placed = written(members.select("band", "key", "mine", "blocks", "text_id"), "members")
    wanted = texts.join(placed.select("text_id").distinct(), "text_id").select("text_id", "copies", "h1", "h2", "rep")
    body = F.regexp_replace(text_or_empty(), WHITE, " ")
    bodies = docs.select(F.col("doc_id").cast("long").alias("doc_id"), body.alias("body")).select("doc_id", "body", *_identity(F.col("body")))
    there = (bodies.h1 == wanted.h1) & (bodies.h2 == wanted.h2) & bodies.doc_id.eqNullSafe(wanted.rep)
    found = bodies.join(wanted, there).select("text_id", "copies", "body")
    pairs = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("band", "key", F.least("mine", "other").alias("bi"), F.greatest("mine", "other").alias("bj"), "mine", "text_id")
    shipped = pairs.join(found, "text_id").select("band", "key", "bi", "bj", "mine", "text_id", "copies", "body").repartition("band", "key", "bi", "bj").sortWithinPartitions("band", "key", "bi", "bj")
    links = written(_compared(shipped, width, bands, rows, step, threshold, tolerance, block), "links")
    roots = components(links.select(F.col("text_id").alias("a"), F.col("to_id").alias("b")))
    counts = links.groupBy("text_id").agg(F.sum("docs").alias("docs"), F.sum("texts").alias("texts"))
    classed = texts.drop("keys", "runs").join(counts, "text_id", "left").join(roots, texts.text_id == roots.node, "left").withColumn("class", F.coalesce("root", "text_id"))
    classed = written(classed.select("text_id", "h1", "h2", "rep", "copies", "docs", "texts", "class"), "classed")
    first = F.struct(F.col("rep").isNull().alias("none"), "rep", "text_id")
    classes = classed.groupBy("class").agg(F.count("*").alias("members"), F.min("rep").alias("class_id"), F.sum("copies").alias("class_size"), F.min(first)["text_id"].alias("first"))
    per_text = join_split(classed, classes, ["class"], "members", classed.count()).select(
        "h1", "h2", "rep", "copies", "class_id", "class_size", (F.col("copies") - 1 + F.coalesce("docs", F.lit(0))).alias("n_links"), F.coalesce("texts", F.lit(0)).alias("n_text_links"), (F.col("text_id") == F.col("first")).alias("stays"),
    )
    return keyed.select("doc_id", "h1", "h2"), written(per_text, "per-text")


def similar_documents(docs: DataFrame, **settings) -> DataFrame:
    """Per document: doc_id, class_id, class_size (documents), n_links (documents), n_text_links (different texts)."""
    keyed, per_text = classed_texts(docs, **settings)
    found = per_text.drop("rep", "stays")
    return join_split(keyed, found, ["h1", "h2"], "copies", keyed.count()).drop("h1", "h2")


def keep_one_of_each(docs: DataFrame, **settings) -> DataFrame:
    """Of each class the row of ``docs`` (all columns) with the smallest id, once.

    Rows are told apart by id and text, so rows of other classes that share an id, or have none, all stay.
    """
    _, per_text = classed_texts(docs, **settings)
    low = F.lit(-(1 << 63))
    kept = per_text.where("stays").select(F.coalesce("rep", low).alias("__id"), F.col("h1").alias("__h1"), F.col("h2").alias("__h2"))
    h1, h2 = _identity(F.regexp_replace(text_or_empty(), WHITE, " "))
    own = docs.withColumns({"__id": F.coalesce(F.col("doc_id").cast("long"), low), "__h1": h1, "__h2": h2})
    names = ["__id", "__h1", "__h2"]
    return own.join(kept, names, "left_semi").dropDuplicates(names).select(*docs.columns)
