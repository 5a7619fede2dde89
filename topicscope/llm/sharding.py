"""K-d tree sharding: metadata space is split at weighted medians until each leaf holds no more than the target bytes.

The dimensions are log size and, as ``by`` says, language and source (copies of a text often come from several sources, so by default the
source is not among them: equal texts shall lie together); the ``NAMED`` languages and sources with the most bytes have coordinates of their own
in the order of their names, all others share the last one. Documents are summed into a grid over these (each cell cut in ``CUTS`` by
the text's hash): a table of at most 65,536 sums. A node that holds s times the target is split along its widest dimension (weighted
standard deviation of the coordinates, as a share of those in use) at the weighted quantile floor(s / 2) / s. The cell that holds the quantile
is opened: its documents are summed by 4,096 steps of the text's hash and the split goes between steps, so equal texts stay together; only
where a step alone is heavier than the tolerance - a hot group of copies - its documents are dealt by a hash of id and text. All nodes of a level
are worked on together, one or two passes a level. The tree is a nested expression of one split less than there are leaves, so documents
are placed where they are read.

Defined results: a null text has 0 bytes and lies with empty texts; a null language or source counts as an empty name; a missing column is
no dimension; slots of equal rows differ; an empty table gives no rows; fewer documents than shards leave shards empty.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import text_or_empty, uniform, written

SIZE_BINS, NAMED, CUTS, STEPS, ID_STEPS = 64, 15, 4, 4096, 1024
#: Columns of the coordinates and how many values each has; a cell is one value of each, then the cut.
DIMENSIONS, SCALES = ("size_bin", "lang_bin", "source_bin"), (SIZE_BINS, NAMED + 1, NAMED + 1)


@dataclass
class Node:
    """``cells``: (size bin, lang bin, source bin, cut, weight) of the grid; ``shards``: how many leaves it is to have."""

    shards: int
    first: int
    cells: list[tuple]
    split: tuple | None = None
    left: Node | None = None
    right: Node | None = None


@dataclass
class Space:
    """The names that have coordinates of their own, by column."""

    names: dict[str, list[str]] = field(default_factory=dict)

    @classmethod
    def of(cls, docs: DataFrame, by: tuple[str, ...]) -> Space:
        found = {}
        for column in by:
            if column in docs.columns:
                sums = docs.groupBy(F.coalesce(column, F.lit("")).alias("name")).agg(F.sum(_size()).alias("w"))
                found[column] = sorted(r["name"] for r in sums.orderBy(F.desc("w"), "name").limit(NAMED).collect())
        return cls(found)

    def bin(self, column: str) -> Column:
        at = F.lit(NAMED if self.names.get(column) else 0)
        for i, name in enumerate(self.names.get(column, [])):
            at = F.when(F.coalesce(column, F.lit("")) == name, i).otherwise(at)
        return at.cast("int").alias(f"{column}_bin")

    def coordinates(self) -> list[Column]:
        place = uniform(1, text_or_empty())
        return [
            _size().alias("size"), F.least(F.lit(SIZE_BINS - 1), F.floor(F.log2(_size()) * 2)).cast("int").alias("size_bin"), self.bin("lang"), self.bin("source"),
            place.alias("place"), F.floor(place * CUTS).cast("int").alias("cut"), uniform(2, F.col("doc_id").cast("long"), text_or_empty()).alias("lot"),
        ]


def _size() -> Column:
    return (F.octet_length(text_or_empty().cast("binary")) + 8).cast("long")


def _order(dimension: int) -> list[int]:
    """The dimensions with the given one first."""
    return [dimension, *(d for d in range(len(DIMENSIONS)) if d != dimension)]


def _code(dimension: int) -> Column:
    at = F.lit(0)
    for d in _order(dimension):
        at = at * SCALES[d] + F.col(DIMENSIONS[d])
    return (at * CUTS + F.col("cut")).cast("int")


def _code_of(cell: tuple, dimension: int) -> int:
    at = 0
    for d in _order(dimension):
        at = at * SCALES[d] + cell[d]
    return at * CUTS + cell[len(DIMENSIONS)]


def placed(docs: DataFrame, space: Space) -> DataFrame:
    """Per document its size, checksum and coordinates."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.crc32(text_or_empty().cast("binary")).alias("text_crc32"), F.monotonically_increasing_id().alias("row"), *space.coordinates())


def _spread(cells: list[tuple], dimension: int, used: list[int]) -> float:
    """The standard deviation of a coordinate, weighted by bytes, as a share of the coordinates in use."""
    total = sum(c[-1] for c in cells) or 1
    mean = sum(c[dimension] * c[-1] for c in cells) / total
    return math.sqrt(sum((c[dimension] - mean) ** 2 * c[-1] for c in cells) / total) / used[dimension]


def _steps(rows: DataFrame, nodes: list[tuple], key: Column, extra: Column | None) -> dict[int, dict[int, int]]:
    """The weights of each open cell by steps; ``nodes``: (which, node expression, cell condition)."""
    which = None
    for i, inside in nodes:
        which = F.when(inside, i) if which is None else which.when(inside, i)
    found = rows.withColumn("which", which).where(F.col("which").isNotNull() if extra is None else F.col("which").isNotNull() & extra).groupBy("which", key.alias("step")).agg(F.sum("size").alias("w")).collect()
    out: dict[int, dict[int, int]] = {}
    for r in found:
        out.setdefault(r["which"], {})[r["step"]] = r["w"]
    return out


def _passing(weights: dict[int, int], goal: float) -> tuple[int, float]:
    """The step in which the running sum passes ``goal``, and the sum before it."""
    before = 0.0
    for step in sorted(weights):
        if before + weights[step] > goal:
            return step, before
        before += weights[step]
    return max(weights, default=0) + 1, before


def right_of(split: tuple) -> Column:
    """Whether a document lies beyond a split (dimension, code, low, high, lot)."""
    dimension, code, low, high, lot = split
    inside = (F.col("place") >= high) | ((F.col("place") >= low) & (F.col("lot") >= lot)) if low < high else F.col("place") >= low
    return (_code(dimension) > code) | ((_code(dimension) == code) & inside)


def build_tree(rows: DataFrame, count: int = 24, target_bytes: int | None = None, tolerance: float = 0.05) -> Node:
    """``rows`` as ``placed`` gives them. Leaves hold ``target_bytes`` at most if given (but for ``tolerance``), else there are ``count``.

    ``tolerance``: share of a leaf's bytes that may stay unsplit at a quantile.
    """
    grid = rows.groupBy(*DIMENSIONS, "cut").agg(F.sum("size").alias("w")).collect()  # at most 65,536 cells
    cells = [tuple(r) for r in grid]
    total = sum(c[-1] for c in cells)
    leaves = max(1, math.ceil(total / target_bytes)) if target_bytes else count
    root, slack = Node(leaves, 0, cells), tolerance * total / leaves
    used = [1 + max((c[d] for c in cells), default=0) - min((c[d] for c in cells), default=0) for d in range(len(DIMENSIONS))]
    level: list[tuple[Node, Column]] = [(root, F.lit(True))]
    while level:
        work, opened = [], []
        for node, inside in level:
            if node.shards == 1:
                continue
            dimension = max(range(len(DIMENSIONS)), key=lambda d: (_spread(node.cells, d, used), -d))
            weights: dict[int, int] = {}
            for c in node.cells:
                weights[_code_of(c, dimension)] = weights.get(_code_of(c, dimension), 0) + c[-1]
            goal = sum(weights.values()) * (node.shards // 2) / node.shards
            code, before = _passing(weights, goal)
            work.append([node, inside, dimension, code, goal - before])
            opened.append((len(work) - 1, inside & (_code(dimension) == code)))
        if not work:
            break
        steps = _steps(rows, opened, F.floor(F.col("place") * STEPS).cast("int"), None)
        heavy, cut_at = [], {}
        for i, (_, _, _, _, goal) in enumerate(work):
            own = steps.get(i, {})
            step, before = _passing(own, goal)
            w = own.get(step, 0)
            cut_at[i] = [step, goal - before, 2.0]
            if w > slack:
                heavy.append((i, opened[i][1] & (F.floor(F.col("place") * STEPS) == step)))
            elif w and goal - before > w / 2:  # the whole step to the nearer side
                cut_at[i][0] = step + 1
        if heavy:
            lots = _steps(rows, heavy, F.floor(F.col("lot") * ID_STEPS).cast("int"), None)
            for i, _ in heavy:
                step, before = _passing(lots[i], cut_at[i][1])
                w = lots[i].get(step, 0)
                cut_at[i][2] = (step + (w > 0 and cut_at[i][1] - before > w / 2)) / ID_STEPS
        level = []
        for i, (node, inside, dimension, code, _) in enumerate(work):
            step, _, lot = cut_at[i]
            low = step / STEPS
            node.split = (dimension, code, low, (step + 1) / STEPS if lot < 2 else low, lot)
            share = node.shards // 2
            left, right = [], []
            for c in node.cells:
                at = _code_of(c, dimension)
                if at != code:
                    (left if at < code else right).append(c)
            here = [c for c in node.cells if _code_of(c, dimension) == code]
            goal_left = work[i][4]
            for c in here:  # one cell; its weight is shared as cut
                left.append((*c[:-1], min(c[-1], max(0, round(goal_left)))))
                right.append((*c[:-1], c[-1] - left[-1][-1]))
            node.left, node.right = Node(share, node.first, left), Node(node.shards - share, node.first + share, right)
            beyond = right_of(node.split)
            level += [(node.left, inside & ~beyond), (node.right, inside & beyond)]
    return root


def shard_of(node: Node) -> Column:
    if node.split is None or node.left is None or node.right is None:
        return F.lit(node.first)
    return F.when(right_of(node.split), shard_of(node.right)).otherwise(shard_of(node.left))


def shards(docs: DataFrame, count: int = 24, target_bytes: int | None = None, by: tuple[str, ...] = ("lang",), per_part: int = 20_000) -> DataFrame:
    """Per document: doc_id, size, text_crc32, law, shard, slot, grown_shard; shards of ``target_bytes`` at most if given, else ``count`` of them.

    Slots are numbered by parts of a shard: rows within a part, then the parts' counts, so no shard is gathered.
    """
    rows = written(placed(docs, Space.of(docs, by)), "placed")
    tree = build_tree(rows, count, target_bytes)
    parts = max(1, math.ceil(rows.count() / tree.shards / per_part))
    dealt = rows.select("doc_id", "size", "text_crc32", shard_of(tree).cast("int").alias("shard"), F.floor(uniform(3, "row") * parts).cast("int").alias("part"))
    slotted = dealt.withColumn("place", F.row_number().over(Window.partitionBy("shard", "part").orderBy("doc_id", "text_crc32", "size")))
    counts = dealt.groupBy("shard", "part").agg(F.count("*").alias("n"))
    before = counts.select("shard", "part", (F.sum("n").over(Window.partitionBy("shard").orderBy("part")) - F.col("n")).alias("before"))
    out = slotted.join(before, ["shard", "part"])
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("before") + F.col("place") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, count: int = 24, target_bytes: int | None = None, by: tuple[str, ...] = ("lang",)) -> None:
    """The documents (all columns) as a Parquet folder for each shard; documents are placed where they are read."""
    space = Space.of(docs, by)
    tree = build_tree(written(placed(docs, space), "placed"), count, target_bytes)
    named = [c for c in by if c in docs.columns]
    whole = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("__row"), "doc_id", "text", *named)
    whole.select("__row", *space.coordinates()).select("__row.*", shard_of(tree).cast("int").alias("__shard")).write.partitionBy("__shard").parquet(path)
