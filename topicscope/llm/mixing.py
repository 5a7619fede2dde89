"""Mixing sources to target weights by Pareto order sampling.

Targets: the sources share 100 % of all words by their weights; a target stops at ``most`` times its
source's size and the excess is shared again by weight. The fixed point is target = min(cap, level * weight);
sorting sources by cap / weight makes the level the largest of the prefix quotients, one window over sources.

Sampling: with r = target / size of its source, a document is due r * (1 + a * (g - mean g)) copies, where
g in [0, 1) grows with the document's size and the word-weighted mean keeps the source's sum; ``tilt`` bounds a,
and a is lowered where a document would be due more than ``most``. Whole copies are certain. The remaining
fraction f is an inclusion probability: documents are ranked by (u / (1 - u)) / (f / (1 - f)) with u uniform
from a hash, and the first ones are taken until the source's remaining words are used up. Where a long document is the first that no longer
fits, the order is gone through again, ``passes`` times, without the documents that are longer than what is left. At most
``closings`` further documents per source close the gap that is left then.

The cut of a source is found from sums over 4,096 bins of the rank, then over 4,096 bins of the cut bin, and only
what falls into that one part of 16.8 million is put in order, so a source with a third of all rows is never
gathered. A source's plan is a row of numbers. While there are few sources (``FEW`` and 16 MB of names at most), every
table with a row per source is sent to all tasks and documents are mapped against it; beyond that documents meet it in a shuffle in
which each source is dealt into ``SALTS`` parts.

Defined results: null text has no words and is taken with 0 words; null source is a source of its own, last;
rows that repeat an id and a text are decided alike, rows of one id (or none) and other texts each for themselves; sources without
words get target 0; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, text_or_empty, uniform, written

BINS = 4096
#: Sources whose rows are sent to all tasks, and parts of a source beyond that.
FEW, SALTS = 50_000, 64


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def _leaning(size: str = "size") -> Column:
    return F.col(size) / (F.col(size) + F.lit(200.0))


def source_targets(sized: DataFrame, weights: tuple[float, ...], most: float) -> DataFrame:
    """Per source: source_size, target, ratio, the word-weighted mean of g, and room for the tilt."""
    sums = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum(F.col("size") * _leaning()).alias("g_sum"))
    order = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weighed = sums.withColumn("weight", F.element_at(F.array(*map(F.lit, map(float, weights))), (order % len(weights) + 1).cast("int"))).withColumn("cap", most * F.col("source_size"))
    by_ratio = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before, after = by_ratio.rowsBetween(Window.unboundedPreceding, -1), by_ratio.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.partitionBy()
    leveled = (
        weighed.withColumn("quotient", (F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after))
        .withColumn("target", F.least("cap", F.max("quotient").over(everything) * F.col("weight")))
    )
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    return leveled.select("source", "source_size", "target", ratio.alias("ratio"), F.when(F.col("source_size") > 0, F.col("g_sum") / F.col("source_size")).otherwise(0.0).alias("g_mean"))


def _due(most: float, tilt: float) -> Column:
    room = F.when(F.col("ratio") > 0, F.greatest(F.lit(0.0), F.least(F.lit(tilt), most / F.col("ratio") - 1))).otherwise(0.0)
    return F.least(F.lit(float(most)), F.col("ratio") * (1 + room * (_leaning() - F.col("g_mean"))))


def _ranked(rows: DataFrame, most: float, tilt: float, seed: int) -> DataFrame:
    """Adds the certain copies (``whole``) and the rank ``v`` in (0, 1), null where no fraction remains."""
    rows = rows.withColumn("due", _due(most, tilt)).withColumn("whole", F.floor(F.col("due") + 1e-9)).withColumn("f", F.col("due") - F.col("whole"))
    u = uniform(seed, "who")
    a, b = u / (1 - u), F.col("f") / (1 - F.col("f"))
    return rows.withColumn("v", F.when(F.col("f") > 1e-9, a / (a + b))).drop("due", "f")


class Sources:
    """Joins of many rows with a table of one row per source, null included."""

    def __init__(self, per_source: DataFrame) -> None:
        n, size = per_source.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("source")), F.lit(0))).first()
        self.few = n <= FEW and size <= 1 << 24

    def join(self, left: DataFrame, right: DataFrame, how: str = "inner") -> DataFrame:
        """Keeps the source of the left side."""
        right = right.withColumnRenamed("source", "__source")
        same = F.col("source").eqNullSafe(F.col("__source"))
        if self.few:
            return left.join(F.broadcast(right), same, how).drop("__source")
        names = [c for c in left.columns if c != "source"]
        left = left.withColumn("__salt", F.pmod(F.xxhash64(*names), F.lit(SALTS)).cast("int"))
        right = right.withColumn("__part", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        return left.join(right, same & (F.col("__salt") == F.col("__part")), how).drop("__source", "__salt", "__part")


def _cut_bin(candidates: DataFrame, limits: DataFrame, bin_: Column, sources: Sources) -> DataFrame:
    """Per source the first bin at which the words pass ``rest``, and what ``rest`` leaves before it; none if they never pass it."""
    sums = candidates.groupBy("source", bin_.alias("bin")).agg(F.sum("size").alias("words"))
    upto = F.sum("words").over(Window.partitionBy("source").orderBy("bin"))
    passed = sources.join(sums.withColumn("upto", upto), limits.select("source", "rest")).where("upto > rest")
    first = passed.groupBy("source").agg(F.min_by(F.struct("bin", (F.col("rest") - F.col("upto") + F.col("words")).alias("rest")), "bin").alias("x"))
    return first.select("source", F.col("x.bin").alias("bin"), F.col("x.rest").alias("rest"))


def _chosen() -> Column:
    """Whether a document is taken beyond its certain copies, given its source's plan."""
    passed = F.exists("passes", lambda p: (F.col("size") <= p["most"]) & (F.col("v") < p["upto"]))
    return F.coalesce((F.col("v") <= F.col("v_cut")) | (F.col("v").isNotNull() & (passed | F.array_contains("closing", F.col("who")))), F.lit(False))


def mixing_plan(sized: DataFrame, weights: tuple[float, ...] = (5, 2, 1), most: int = 3, tilt: float = 0.25, seed: int = 17, passes: int = 3, closings: int = 2) -> DataFrame:
    """A row for each source: its target, what a document is due, the last rank taken, what each pass takes, and documents (``who``) that close the gap."""
    targets = written(source_targets(sized, weights, most), "targets")
    sources = Sources(targets)
    rows = written(_ranked(sources.join(sized, targets), most, tilt, seed), "ranked")
    certain = rows.groupBy("source", "target").agg(F.sum(F.col("whole") * F.col("size")).alias("sure"))
    rest = written(certain.select("source", (F.col("target") - F.col("sure")).alias("rest")), "rest")
    open_ = rows.where("v is not null and size > 0")
    bin1 = F.floor(F.col("v") * BINS)
    cut1 = written(_cut_bin(open_, rest, bin1, sources), "cut")
    in1 = sources.join(open_, cut1.select("source", F.col("bin").alias("bin1"))).where(bin1 == F.col("bin1"))
    bin2 = F.floor(F.col("v") * BINS * BINS)
    cut2 = written(_cut_bin(in1, cut1, bin2, sources), "cut")
    in2 = sources.join(in1, cut2.select("source", F.col("bin").alias("bin2"), "rest")).where(bin2 == F.col("bin2"))
    upto = F.sum("size").over(Window.partitionBy("source").orderBy("v"))  # equal ranks together
    last = in2.withColumn("upto", upto).where("upto <= rest").groupBy("source").agg(F.max("v").alias("v_last"))
    edge = sources.join(cut2.select("source", (F.col("bin") / float(BINS * BINS)).alias("v_edge")), last, "left")
    # below the cut bin everything is taken; without a cut every candidate is
    cuts = sources.join(targets, edge, "left").select(
        "source", "source_size", "target", "ratio", "g_mean",
        F.when(F.col("v_edge").isNull(), 1.0).otherwise(F.coalesce("v_last", F.col("v_edge") - 1e-16)).alias("v_cut"),
        F.array().cast("array<struct<most:long,upto:double>>").alias("passes"), F.array().cast("array<long>").alias("closing"),
    )
    plan = written(cuts, "plan")
    for i in range(passes + closings):
        state = sources.join(open_, plan.select("source", "v_cut", "passes", "closing")).withColumn("taken", _chosen()).drop("v_cut", "passes", "closing")
        used = state.where("taken").groupBy("source").agg(F.sum("size").alias("used"))
        gaps = written(sources.join(rest, used, "left").select("source", (F.col("rest") - F.coalesce("used", F.lit(0))).alias("rest")), "gaps")
        fits = sources.join(state.where("not taken"), gaps).where("size <= rest").drop("rest")
        if i < passes:
            cut = sources.join(gaps, _cut_bin(fits, gaps, bin1, sources).select("source", "bin"), "left")
            more = F.array(F.struct(F.floor("rest").alias("most"), F.coalesce(F.col("bin") / float(BINS), F.lit(2.0)).alias("upto")))
            plan = written(sources.join(plan, cut.select("source", more.alias("more"))).withColumn("passes", F.concat("passes", "more")).drop("more"), "plan")
        else:
            together = fits.groupBy("source", "who", "v").agg(F.sum("size").alias("size"))  # repeated rows are taken together
            best = sources.join(together, gaps).where("size <= rest").groupBy("source").agg(F.max(F.struct("size", (-F.col("v")).alias("v"), "who"))["who"].alias("more"))
            plan = written(sources.join(plan, best, "left").withColumn("closing", F.when(F.col("more").isNull(), F.col("closing")).otherwise(F.concat("closing", F.array("more")))).drop("more"), "plan")
    return plan


def _copies(rows: DataFrame, plan: DataFrame, most: float, tilt: float, seed: int) -> DataFrame:
    """Adds ``copies``."""
    ranked = _ranked(Sources(plan).join(rows, plan), most, tilt, seed)
    return ranked.withColumn("copies", F.col("whole") + _chosen().cast("long"))


def sizes(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "source", word_count(text_or_empty()).alias("size"), _who())


def _who() -> Column:
    """What tells documents apart: id and text."""
    return F.xxhash64("doc_id", text_or_empty()).alias("who")


def mix(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), most: int = 3, tilt: float = 0.25, seed: int = 17) -> DataFrame:
    """Per document: doc_id, size, source_size, target, taken, copies."""
    sized = written(sizes(docs), "sizes")
    plan = mixing_plan(sized, weights, most, tilt, seed)
    return _copies(sized, plan, most, tilt, seed).select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).cast("long").alias("taken"), "copies")


def mixed_documents(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), most: int = 3, tilt: float = 0.25, seed: int = 17) -> DataFrame:
    """The rows of ``docs`` (all columns), each as often as the mix takes it."""
    plan = mixing_plan(written(sizes(docs), "sizes"), weights, most, tilt, seed)
    rows = docs.select("doc_id", "source", word_count(text_or_empty()).alias("size"), _who(), F.struct(*[docs[c] for c in docs.columns]).alias("__row"))
    often = _copies(rows, plan, most, tilt, seed).where("copies > 0").select("__row", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("__copy"))
    return often.select("__row.*")
