"""Token counts by a two-tier lookup on the map side; pre-tokens are never shuffled.

A sentence-piece BPE of this kind never merges across the start of a run of word marks, nor across a
line feed (``_Counter`` proves both from the vocabulary and otherwise encodes whole texts). So a text's
count is the sum of its units' counts: a mark with the characters up to the next one.

Tier 1: each task lists the units it meets most often in one summary of fixed size. Summaries are merged as wholes, ``FAN`` into
one, until one is left - units are not dealt by key -, and its units go with their lengths to all workers as one
table of at most ``table_size`` entries. Tier 2: other units are encoded once per worker and kept in a
cache of bounded size. Units of more than ``LONGEST`` characters (text without spaces, say) are encoded wherever they are met and kept
nowhere, so tables and caches are bounded in bytes as well. The tiers decide speed only; every count is the library's own.

Defined results: null text is empty and has 0 tokens; repeated rows are counted each; an empty table gives
no rows; texts of any length are read whole.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written

MARK = "▁"
UNIT = re.compile(f"{MARK}+[^{MARK}\n]*|\n[^{MARK}\n]*|[^{MARK}\n]+")
#: Characters of a unit that may be kept, and summaries merged by one task.
LONGEST, FAN = 64, 64
SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


def units(text: str) -> list[str]:
    """The units of a text; a leading space stands for the mark.

    >>> units("ab c")
    [' ab', ' c']
    """
    if not text:
        return []
    if "  " in text or MARK in text or text[0] == " ":
        return [u.replace(MARK, " ") for u in UNIT.findall(MARK + text.replace(" ", MARK))]
    words = text.replace("\n", " \n").split(" ")
    return [w if w[:1] == "\n" else f" {w}" for w in words]


class _Counter:
    """Counts with one vocabulary in one worker."""

    held: dict[str, _Counter] = {}

    def __init__(self, path: str) -> None:
        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = (self.model.id_to_piece(i) for i in range(self.model.get_piece_size()))
        self.splits = not any(re.search(f"[^{MARK}]{MARK}|\n", p) for p in pieces) and self.model.encode(" \na", out_type=str)[:1] == [MARK * 2]
        self.cache: dict[str, int] = {}

    @classmethod
    def of(cls, path: str) -> _Counter:
        if path not in cls.held:
            cls.held[path] = cls(path)
        return cls.held[path]

    def unit(self, u: str) -> int:
        """The model puts a mark before what it encodes: a unit's own mark, or one too many before a line feed."""
        return len(self.model.encode(u[1:], num_threads=1)) if u[:1] == " " and len(u) > 1 else 1 if u == " " else len(self.model.encode(u, num_threads=1)) - 1

    def text(self, text: str, frequent: dict[str, int], cache_size: int) -> int:
        if not self.splits:
            return len(self.model.encode(text, num_threads=1))
        cache, total = self.cache, 0
        for u in units(text):
            n = frequent.get(u)
            if n is None and (n := cache.get(u)) is None:
                if len(u) > LONGEST:
                    total += self.unit(u)
                    continue
                if len(cache) >= cache_size:
                    cache.clear()
                n = cache[u] = self.unit(u)
            total += n
        return total


def _summaries(batches: Iterator[pa.RecordBatch], kept: int) -> Iterator[pa.RecordBatch]:
    """A task's most frequent units; while it counts, rare ones are forgotten whenever there are many."""
    seen: Counter[str] = Counter()
    for batch in batches:
        for text in batch.column(0).to_pylist():
            seen.update(u for u in units(text) if len(u) <= LONGEST)
            if len(seen) > 40 * kept:
                seen = Counter(dict(seen.most_common(10 * kept)))
    yield _summary(seen, kept)


def _summary(seen: Counter[str], kept: int) -> pa.RecordBatch:
    """One row; no row without a unit."""
    top = sorted(seen.items(), key=lambda x: (-x[1], x[0]))[:kept]
    rows = ([[u for u, _ in top]], [[n for _, n in top]]) if top else ([], [])
    return pa.RecordBatch.from_arrays([pa.array(rows[0], pa.list_(pa.string())), pa.array(rows[1], pa.list_(pa.int64()))], ["units", "ns"])


def _merged(batches: Iterator[pa.RecordBatch], kept: int) -> Iterator[pa.RecordBatch]:
    seen: Counter[str] = Counter()
    for batch in batches:
        for found, ns in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            for u, n in zip(found, ns, strict=True):
                seen[u] += n
    yield _summary(seen, kept)


def frequent_units(docs: DataFrame, table_size: int, kept: int) -> list[str]:
    """The units to be sent to all workers, at most ``table_size``, by a tree of merged summaries."""
    schema = "units array<string>, ns array<long>"
    tree = written(docs.select(F.coalesce("text", F.lit("")).alias("text")).mapInArrow(lambda b: _summaries(b, kept), schema), "units")
    while (n := tree.count()) > 1:
        tree = written(tree.repartition(-(-n // FAN)).mapInArrow(lambda b: _merged(b, table_size), schema), "units")
    top = tree.first()
    return list(top["units"]) if top else []


def token_counts(docs: DataFrame, model_path: str, limit: int = 4096, table_size: int = 16384, kept: int = 4096, cache_size: int = 300_000) -> DataFrame:
    """Per document: doc_id, n_bytes, n_tokens, over_limit (more tokens than ``limit``)."""
    own = _Counter.of(model_path)
    table = {u: own.unit(u) for u in frequent_units(docs, table_size, kept)} if own.splits else {}
    sent = docs.sparkSession.sparkContext.broadcast(table)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter, frequent = _Counter.of(model_path), sent.value
        for batch in batches:
            texts = batch.column(1)
            n = pa.array([counter.text(t, frequent, cache_size) for t in texts.to_pylist()], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), pc.binary_length(texts).cast(pa.int64()), n, pc.greater(n, limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(count, SCHEMA)
