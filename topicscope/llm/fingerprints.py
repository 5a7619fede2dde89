"""Fingerprints from improbable features, kept in chained Bloom filters.

Every window of 64 bytes has an entropy level from 0 to 1000. How rare each level is, is counted over all windows of
all documents; a window's rank is the rarity of its level, the rarest first, and levels under 100 are never taken. In each run
of 64 windows the leftmost best rank scores; windows that score 16 times or more are features. A feature's hash sets five of 2,048 bits;
after 160 features the next filter begins. Likeness compares each filter of the digest that has fewer with its best
counterpart by shared bits, from what chance gives (0) to the most possible (1), weighted by the features it holds.

Texts under 192 bytes have too few windows: there each run of 8 bytes is a feature. A text without any feature
(one byte repeated, say) has its own hash as the only one.

A document's successor is the next one by ascending id (then by hash of its text; null ids last). Documents are dealt into ranges in
this order and sorted there; the first document of each range is also sent to the range before it, the very first to the last range.
Ranges hold about ``range_bytes`` of text, so their number grows with the input without a limit (100 TB: 400,000 ranges, whose bounds of
some 10 MB are all that is sent to every task); small inputs have ``least_ranges`` for each shuffle partition. Bounds lie between pairs of id
and hash, so documents without an id are dealt as well. A range is read as a stream, so it may also be larger.

Defined results: null text is empty; empty texts have the fingerprint ``0:0:`` and are like each other (1) and unlike all
others (0); rows that repeat an id follow each other; a single document is its own successor; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import uniform

WINDOW, LEVELS, WEAK, SHORT, SHORT_RUN = 64, 1001, 100, 192, 8
RUN, LEAST_SCORE, BITS, PER_FILTER, HASHES = 64, 16, 2048, 160, 5
SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"

_C = np.arange(WINDOW + 2, dtype=np.float64)
_F = np.round(np.where(_C > 0, _C * np.log2(np.maximum(_C, 1)), 0) * 65536).astype(np.int64)
_LEAVES, _ENTERS = np.r_[0, _F[:-1] - _F[1:]].astype(np.int64), np.r_[_F[1:] - _F[:-1], 0].astype(np.int64)


def entropy_levels(data: np.ndarray) -> np.ndarray:
    """The level of each window of ``data``; sums move from window to window by whole numbers, so they are exact."""
    n = len(data) - WINDOW + 1
    if n <= 0:
        return np.empty(0, np.int32)
    ahead, behind = np.ones(len(data), np.uint8), np.zeros(len(data), np.uint8)  # equal bytes in the window from here (with this one), and to here
    for d in range(1, WINDOW):
        same = (data[:-d] == data[d:]).view(np.uint8)
        ahead[:-d] += same
        behind[d:] += same
    first = _F[np.bincount(data[:WINDOW], minlength=256)].sum()
    # what leaves counts itself; what enters meets the 63 bytes before it
    moves = _LEAVES[ahead[: n - 1]] + _ENTERS[behind[WINDOW:]]
    sums = np.r_[first, first + np.cumsum(moves)]
    return ((6 * 65536 * WINDOW - sums) * 1000 // (6 * 65536 * WINDOW)).astype(np.int32)


def rarity(counts: dict[int, int]) -> np.ndarray:
    """The rank of each level: the rarest level is 1; weak and unseen ones come last."""
    seen = [counts.get(x, 0) for x in range(LEVELS)]
    order = sorted((x for x in range(WEAK, LEVELS)), key=lambda x: (seen[x] or 1 << 62, x))
    ranks = np.full(LEVELS, LEVELS + 1, np.int32)
    ranks[order] = np.arange(1, len(order) + 1)
    return ranks


def _mixed(words: np.ndarray) -> np.ndarray:
    h = np.full(len(words), 0x243F6A8885A308D3, np.uint64)
    for i in range(words.shape[1]):
        h = (h ^ words[:, i]) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(32)
    return h


def _runs(data: np.ndarray, starts: np.ndarray, width: int) -> np.ndarray:
    return _mixed(np.ascontiguousarray(data[starts[:, None] + np.arange(width)]).view(np.uint64))


def features(texts: list[bytes], ranks: np.ndarray) -> list[np.ndarray]:
    """The feature hashes of each text in order of place; texts are looked at together to share the work."""
    data = np.frombuffer(b"".join(texts), np.uint8)
    ends = np.cumsum([0, *map(len, texts)])
    levels = entropy_levels(data)
    score = np.zeros(len(data) + 1, np.int64)
    if len(levels) >= RUN:
        rank = ranks[levels].astype(np.int64)
        best = (rank << 32) | np.arange(len(rank))
        s = 1
        while s < RUN:
            best = np.minimum(best[:-s], best[s:])
            s *= 2
        counts = np.zeros(len(best) + 1, bool)
        for a, b in zip(ends[:-1], ends[1:], strict=True):
            counts[a : max(a, b - WINDOW - RUN + 2)] = True  # runs of windows inside one text
        at = best[counts[:-1]]
        score = np.bincount(at[(at >> 32) <= LEVELS] & 0xFFFFFFFF, minlength=len(data) + 1)
    chosen = np.flatnonzero(score >= LEAST_SCORE)
    hashes = _runs(data, chosen, WINDOW) if len(chosen) else np.empty(0, np.uint64)
    cuts = np.searchsorted(chosen, ends)
    found = []
    for k, text in enumerate(texts):
        own = hashes[cuts[k] : cuts[k + 1]]
        if len(text) < SHORT:
            own = _runs(data[ends[k] : ends[k + 1]], np.arange(len(text) - SHORT_RUN + 1), SHORT_RUN) if len(text) >= SHORT_RUN else own[:0]
        if not len(own) and text:
            own = np.frombuffer(hashlib.sha256(text).digest()[:8], np.uint64)
        _, first = np.unique(own, return_index=True)
        found.append(own[np.sort(first)])
    return found


def digest(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The filters as rows of bytes, and how many features each holds."""
    n = -(-len(hashes) // PER_FILTER)
    bits = np.zeros((n, BITS), bool)
    row = np.arange(len(hashes)) // PER_FILTER
    for i in range(HASHES):
        bits[row, (hashes >> np.uint64(11 * i)) & np.uint64(BITS - 1)] = True
    return np.packbits(bits, axis=1), np.bincount(row, minlength=n)


def as_text(filters: np.ndarray, held: np.ndarray) -> str:
    return f"{len(filters)}:{held[-1] if len(held) else 0}:{base64.b64encode(filters.tobytes()).decode()}"


def likeness(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """From 0 to 1, the same either way round."""
    if not len(a[0]) or not len(b[0]):
        return float(len(a[0]) == len(b[0]))
    if (len(a[0]), int(a[1].sum()), a[0].tobytes()) > (len(b[0]), int(b[1].sum()), b[0].tobytes()):
        a, b = b, a
    x, y = (np.unpackbits(z[0], axis=1).astype(np.float32) for z in (a, b))
    shared, nx, ny = x @ y.T, x.sum(axis=1)[:, None], y.sum(axis=1)[None, :]
    chance, most = nx * ny / BITS, np.minimum(nx, ny)
    scores = np.clip((shared - chance) / np.maximum(most - chance, 1e-9), 0, 1).max(axis=1)
    return float(min(1.0, (scores * a[1]).sum() / a[1].sum()))


def edited(text: str, following: str) -> str:
    """The last quarter replaced by as many first characters of the following text.

    >>> edited("abcdefgh", "xyz")
    'abcdefxy'
    """
    n = len(text) // 4
    return text[: len(text) - n] + following[:n]


def _histogram(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(LEVELS, np.int64)
    for batch in batches:
        for chunk in _chunks(x.as_py().encode() for x in batch.column(0)):
            levels, at = entropy_levels(np.frombuffer(b"".join(chunk), np.uint8)), 0
            for text in chunk:
                total += np.bincount(levels[at : max(at, at + len(text) - WINDOW + 1)], minlength=LEVELS)
                at += len(text)
    at = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(total[at], pa.int64())], ["level", "n"])


def _chunks(texts: Iterator[bytes], size: int = 200_000) -> Iterator[list[bytes]]:
    held, n = [], 0
    for t in texts:
        held.append(t)
        n += len(t)
        if n >= size:
            yield held
            held, n = [], 0
    if held:
        yield held


def level_counts(docs: DataFrame) -> dict[int, int]:
    """How often each level occurs over all windows of all texts (1,001 numbers)."""
    rows = docs.select(F.coalesce("text", F.lit("")).alias("text")).mapInArrow(_histogram, "level long, n long").groupBy("level").agg(F.sum("n").alias("n")).collect()
    return {r["level"]: r["n"] for r in rows}


def _bounds(keyed: DataFrame, n: int, ranges: int, drawn: int = 20) -> tuple[np.ndarray, np.ndarray]:
    """Sorted bounds (key, hash) between some ``ranges`` ranges of equal bytes; documents are drawn by a hash for this, ``drawn`` a range, and weigh their bytes."""
    found = keyed.where(uniform(7, "key", "hash") * n < drawn * ranges).select("key", "hash", F.octet_length("text").alias("size")).distinct().orderBy("key", "hash").toPandas() if ranges > 1 else None
    if found is None or not len(found):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    upto = (found["size"] + 1).cumsum().to_numpy()
    at = np.unique(np.searchsorted(upto, upto[-1] * np.arange(1, ranges) / ranges))
    return found["key"].to_numpy()[at], found["hash"].to_numpy()[at]


def _place(keys: np.ndarray, hashes: np.ndarray, bounds: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """How many bounds are not above each pair.

    >>> _place(np.array([1, 2, 2, 3]), np.array([0, 4, 5, 0]), (np.array([2, 2]), np.array([5, 9])))
    array([0, 0, 1, 2])
    """
    low, high = np.searchsorted(bounds[0], keys, "left"), np.searchsorted(bounds[0], keys, "right")
    for key in np.unique(keys[low < high]):  # keys that are bounds themselves
        at = np.flatnonzero(keys == key)
        a, b = low[at[0]], high[at[0]]
        low[at] = a + np.searchsorted(bounds[1][a:b], hashes[at], "right")
    return low


def _followed(docs: DataFrame, range_bytes: int, least_ranges: int, per_range: int | None) -> DataFrame:
    """Rows of (range, extra, key, hash, doc_id, text), sorted within each range, the last being the next range's first."""
    spark = docs.sparkSession
    text = F.coalesce("text", F.lit(""))
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text")).withColumn("key", F.coalesce("doc_id", F.lit((1 << 63) - 1))).withColumn("hash", F.xxhash64("text"))
    n, size = keyed.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    ranges = max(-(-size // range_bytes), least_ranges * int(spark.conf.get("spark.sql.shuffle.partitions")), n // per_range if per_range else 1)
    bounds = spark.sparkContext.broadcast(_bounds(keyed, n, ranges))

    @F.pandas_udf("int")
    def range_of(key: pd.Series, hash_: pd.Series) -> pd.Series:
        return pd.Series(_place(key.to_numpy(), hash_.to_numpy(), bounds.value))

    rows = keyed.withColumn("range", range_of("key", "hash"))
    firsts = sorted(map(tuple, rows.groupBy("range").agg(F.min(F.struct("key", "hash")).alias("f")).select("range", "f.key", "f.hash").collect()))  # a row per range
    sent = [(key, h, firsts[i - 1][0]) for i, (_, key, h) in enumerate(firsts)]
    extra = F.broadcast(spark.createDataFrame(sent, "key long, hash long, to int"))
    both = F.explode(F.when(F.col("to").isNull(), F.array(F.struct(F.col("range"), F.lit(0).alias("extra")))).otherwise(F.array(F.struct(F.col("range"), F.lit(0).alias("extra")), F.struct(F.col("to").alias("range"), F.lit(1).alias("extra")))))
    placed = rows.join(extra, ["key", "hash"], "left").select("key", "hash", "doc_id", "text", both.alias("p")).select("p.*", "key", "hash", "doc_id", "text")
    return placed.repartition("range").sortWithinPartitions("range", "extra", "key", "hash")


def fingerprints(docs: DataFrame, range_bytes: int = 1 << 28, least_ranges: int = 8, per_range: int | None = None) -> DataFrame:
    """Per document: its fingerprint, that of its edited text, and their likeness, also to the next document's.

    ``per_range``: documents of a range, where more ranges are wanted than their bytes ask for.
    """
    ranks = rarity(level_counts(docs))

    def rows_of(pairs: list[tuple]) -> list[tuple]:
        """(doc_id, text, next text)"""
        changed = [edited(t, x).encode() for _, t, x in pairs]
        plain = [t.encode() for _, t, _ in pairs] + [pairs[-1][2].encode()]
        own, ours, last = [digest(h) for h in features(plain, ranks)], [digest(h) for h in features(changed, ranks)], len(pairs)
        # a next text is the text of the pair after, but for the end of a range
        following = [own[i + 1] if i + 1 == last or pairs[i + 1][1] is pairs[i][2] else digest(features([pairs[i][2].encode()], ranks)[0]) for i in range(last)]
        return [
            (d, len(t), hashlib.sha256(changed[i]).hexdigest(), as_text(*own[i]), as_text(*ours[i]), likeness(own[i], ours[i]), likeness(own[i], following[i]))
            for i, (d, t, _) in enumerate(pairs)
        ]

    def printed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before, pairs, size = None, [], 0
        for batch in batches:
            out = []
            for at, extra, doc_id, text in zip(*(batch.column(i).to_pylist() for i in (0, 1, 4)), batch.column(5), strict=True):
                text = text.as_py()
                if before is not None and before[0] == at:
                    pairs.append((before[1], before[2], text))
                    size += len(before[2])
                    if size >= 60_000:
                        out += rows_of(pairs)
                        pairs, size = [], 0
                before = None if extra else (at, doc_id, text)
            if out:
                yield _batch(out)
        if pairs:
            yield _batch(rows_of(pairs))

    return _followed(docs, range_bytes, least_ranges, per_range).mapInArrow(printed, SCHEMA)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), *[pa.string()] * 3, pa.float64(), pa.float64()]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], [x.split()[0] for x in SCHEMA.split(", ")])
