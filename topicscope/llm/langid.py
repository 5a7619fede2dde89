"""Language identification by words first, backing off to shorter and shorter character n-grams.

A word that some language's model knows scores log10 of its relative frequency there, and a fixed penalty in
languages that lack it. Other words score by the longest n-grams (with the word's borders) of which any is known,
as the mean over these n-grams. A document's score is the mean over its words; the best language is predicted.

Learning reads text and label of documents outside the held-out third, at most ``training_documents`` of them in
expectation, drawn by a hash (the documented bound of the training sample). Counting is a map with pre-aggregated
sums; each language keeps ``words`` words and ``grams`` n-grams of each order, namely the most frequent sixteenth of that number in each
of 16 parts by hash, so no language is put in order in one task and the model that goes to all workers has a fixed bound per language.

Defined results: text that is null or without any letter is ``und`` with score 0, as is everything when nothing
could be learned; ties go to the first language by name; repeated rows are predicted alike; an empty table gives no
rows; whole texts of any length are read.
"""

from __future__ import annotations

import math
import re
import uuid
from collections import Counter
from collections.abc import Iterable, Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import crc_remainder, give_back, uniform, written

WORDS = re.compile(r"[^\W\d_]+")
ORDERS = range(6, 0, -1)
SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double"


def words_of(text: str) -> list[str]:
    return [w for w in WORDS.findall(text.lower()) if w.isalpha() or any(map(str.isalpha, w))]


def grams_of(word: str, n: int) -> list[str]:
    """The n-grams of a word with a space on either side.

    >>> grams_of("ab", 3)
    [' ab', 'ab ']
    """
    padded = f" {word} "
    return [padded[i : i + n] for i in range(len(padded) - n + 1)]


def _counts(batches: Iterator[pa.RecordBatch], most: int = 60_000) -> Iterator[pa.RecordBatch]:
    """Order 0: words; others: n-grams; each with its count over as many texts as give ``most`` different words."""
    words: dict[str, Counter[str]] = {}
    for batch in batches:
        for lang, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            words.setdefault(lang, Counter()).update(words_of(text.as_py()))
            if len(words[lang]) >= most:
                yield from _counted(lang, words.pop(lang))
    for lang in sorted(words):
        yield from _counted(lang, words.pop(lang))
    give_back()


def _counted(lang: str, words: Counter[str]) -> Iterator[pa.RecordBatch]:
    for order in (0, *ORDERS):
        seen = words
        if order:
            seen = Counter()
            for w, n in words.items():
                for g in grams_of(w, order):
                    seen[g] += n
        k = len(seen)
        yield pa.RecordBatch.from_arrays([pa.array([lang] * k, pa.string()), pa.array([order] * k, pa.int32()), pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], ["lang", "order", "key", "n"])


class Model:
    """Per order a table of keys and a matrix of log10 relative frequencies, one column per language."""

    def __init__(self, rows: Iterable[tuple[str, int, str, int]], totals: dict[tuple[str, int], int], penalty: float = 7.0) -> None:
        """``rows``: language, order, key, count."""
        rows = list(rows)
        self.langs = sorted({lang for lang, _ in totals})
        at = {lang: i for i, lang in enumerate(self.langs)}
        self.penalty, self.name = penalty, uuid.uuid4().hex
        self.keys: list[dict[str, int]] = [{} for _ in range(7)]
        for _, order, key, _ in rows:
            self.keys[order].setdefault(key, len(self.keys[order]))
        self.scores = [np.full((len(k) + 1, len(self.langs)), -penalty, np.float32) for k in self.keys]
        for lang, order, key, n in rows:
            self.scores[order][self.keys[order][key], at[lang]] = max(math.log10(n / totals[lang, order]), -penalty)

    def unseen(self, word: str) -> np.ndarray:
        for order in ORDERS:
            table = self.keys[order]
            found = [table[g] for g in grams_of(word, order) if g in table]
            if found:
                return self.scores[order][found].mean(axis=0)
        return self.scores[0][-1]


class Predictor:
    """Predicts in one worker: scores of unseen words join the known words' matrix until it is full, then they are forgotten."""

    held: dict[str, Predictor] = {}

    def __init__(self, model: Model, cache_size: int = 100_000, sureness: int = 10) -> None:
        self.model, self.sureness, self.known = model, sureness, len(model.keys[0])
        self.matrix = np.empty((self.known + cache_size, len(model.langs)), np.float32)
        self.matrix[: self.known] = model.scores[0][:-1]
        self.table, self.used = dict(model.keys[0]), self.known

    @classmethod
    def of(cls, model: Model) -> Predictor:
        if model.name not in cls.held:
            cls.held.clear()
            cls.held[model.name] = cls(model)
        return cls.held[model.name]

    def place(self, word: str) -> int:
        """The word's row; -1 if it has no letter."""
        found = self.table.get(word)
        if found is not None:
            return found
        if not (word.isalpha() or any(map(str.isalpha, word))):
            found = -1
        else:
            if self.used == len(self.matrix):
                raise OverflowError
            found, self.used = self.used, self.used + 1
            self.matrix[found] = self.model.unseen(word)
        self.table[word] = found
        return found

    def predict(self, text: str) -> tuple[str, float]:
        """``sureness``: the score counts so many words as independent at most."""
        model, words = self.model, WORDS.findall(text.lower())
        if not words or not model.langs:
            return "und", 0.0
        total, n = np.zeros(len(model.langs)), 0
        for part in range(0, len(words), 50_000):
            get, own = self.table.get, words[part : part + 50_000]
            rows = np.fromiter(map(get, own, repeat(-2)), np.int64, len(own))
            missed = np.flatnonzero(rows == -2).tolist()
            if missed:
                if self.used + len(missed) > len(self.matrix) or len(self.table) > 2 * len(self.matrix):
                    self.table, self.used, missed = dict(model.keys[0]), self.known, range(len(own))
                rows[missed] = [self.place(own[i]) for i in missed]
            rows = rows[rows >= 0]
            total += self.matrix[rows].sum(axis=0, dtype=np.float64)
            n += len(rows)
        if not n:
            return "und", 0.0
        mean = total / n
        best = int(np.argmax(mean))
        odds = np.exp((mean - mean[best]) * math.log(10) * min(n, self.sureness))
        return model.langs[best], float(1 / odds.sum())


def train(docs: DataFrame, training_documents: int = 30_000, words: int = 20_000, grams: int = 10_000, seed: int = 5) -> Model:
    """``docs``: text and lang of the documents to learn from."""
    labelled = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    n = labelled.count()
    if n > training_documents:
        labelled = labelled.where(uniform(seed, "text") < training_documents / n)
    counted = labelled.select("lang", "text").mapInArrow(_counts, "lang string, order int, key string, n long").groupBy("lang", "order", "key").agg(F.sum("n").alias("n"))
    counted = written(counted, "counted")
    place = F.row_number().over(Window.partitionBy("lang", "order", F.pmod(F.xxhash64("key"), F.lit(16))).orderBy(F.desc("n"), "key"))
    total = counted.groupBy("lang", "order").agg(F.sum("n").alias("n"))
    most = F.when(F.col("order") == 0, words).otherwise(grams) / 16
    rows = counted.withColumn("place", place).where(F.col("place") <= most).select("lang", "order", "key", "n").toArrow()  # bounded per language
    return Model(sorted(zip(*(rows.column(c).to_pylist() for c in ("lang", "order", "key", "n")), strict=True), key=lambda r: (r[1], r[2], r[0])), {(r["lang"], r["order"]): r["n"] for r in total.collect()})


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """Per document its id, lang_pred and score."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def predicted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        predictor = Predictor.of(sent.value)
        for batch in batches:
            found = [predictor.predict(t.as_py()) for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([x for x, _ in found], pa.string()), pa.array([x for _, x in found], pa.float64())], ["doc_id", "lang_pred", "score"])
        Predictor.held.clear()
        del predictor
        give_back()

    return docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text")).mapInArrow(predicted, "doc_id long, lang_pred string, score double")


def held_out(column: str = "doc_id") -> Column:
    return crc_remainder(column, 3) == 1


def language_of_documents(docs: DataFrame, **settings: int) -> DataFrame:
    """Learns from the documents that are not held out and predicts all: doc_id, held_out, lang_pred, score."""
    model = train(docs.where(~held_out()).select("text", "lang"), **settings)
    return identify(docs, model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def accepted_documents(docs: DataFrame, least_score: float = 0.5, **settings: int) -> DataFrame:
    """The rows of ``docs`` (all columns) whose language is recognised: not ``und`` and with a score of ``least_score`` at least.

    The prediction is made beside the row's other columns, so texts are not shuffled.
    """
    model = train(docs.where(~held_out()).select("text", "lang"), **settings)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def kept(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        predictor = Predictor.of(sent.value)
        for batch in batches:
            found = [predictor.predict(t.as_py() or "") for t in batch.column("text")]
            yield batch.filter(pa.array([x != "und" and s >= least_score for x, s in found], pa.bool_()))
        Predictor.held.clear()
        del predictor
        give_back()

    return docs.mapInArrow(kept, docs.schema)
