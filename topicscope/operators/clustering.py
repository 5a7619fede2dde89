"""Bottom-up merging over a similarity matrix and top-down edge removal over a graph, with all versions scored.

Catalogs have few tables, so a matrix of at most ``MOST`` items is held in one place; larger inputs are cut into
components of the positive graph first (``operators.components``), and single link has a distributed form there.
A merge costs a row of the matrix, not all of it: the likest partner of each cluster and the parts of the quality are kept up to date, and
versions keep the merge that made them, from which their labels follow when they are asked for.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

import numpy as np

MOST = 5000
Labels = dict[str, str]
#: Scores are compared after rounding, ties go to the first.
DIGITS = 9


@dataclass
class Version:
    """One version of a clustering with its quality; ``merged_at`` is the similarity of the last merge."""

    clusters: int
    quality: float
    made: Labels | Callable[[], Labels] = field(repr=False)
    merged_at: float | None = None

    @property
    def labels(self) -> Labels:
        return self.made() if callable(self.made) else self.made


@dataclass
class Clustering:
    labels: Labels
    quality: float
    trace: list[Version] = field(default_factory=list)


def canonical(groups: Iterable[Iterable[str]]) -> Labels:
    """Each item's cluster is called by its smallest item."""
    return {x: min(g) for g in map(list, groups) for x in g}


def groups_of(labels: Labels) -> list[list[str]]:
    out: dict[str, list[str]] = {}
    for x in sorted(labels):
        out.setdefault(labels[x], []).append(x)
    return [out[c] for c in sorted(out)]


def dense(items: list[str], pairs: Iterable[tuple[str, str, float]]) -> np.ndarray:
    if len(items) > MOST:
        raise ValueError(f"{len(items)} items; cut the input into components first (at most {MOST})")
    at = {x: i for i, x in enumerate(items)}
    m = np.zeros((len(items), len(items)))
    for a, b, s in pairs:
        if not 0 <= s <= 1 + 1e-9:
            raise ValueError("similarities lie in 0 .. 1")
        m[at[a], at[b]] = m[at[b], at[a]] = s
    return m


def mean_gap(sim: np.ndarray, groups: list[list[int]], singleton_intra: float = 0.0) -> float:
    """Size-weighted mean of (mean similarity inside a cluster - its largest mean similarity to another cluster)."""
    n = sum(map(len, groups))
    if not n:
        return 0.0
    member = np.zeros((len(groups), sim.shape[0]))
    for i, g in enumerate(groups):
        member[i, g] = 1
    sizes = member.sum(axis=1)
    sums = member @ sim @ member.T
    inside = np.full(len(groups), singleton_intra)
    many = sizes > 1
    inside[many] = np.diag(sums)[many] / (sizes[many] * (sizes[many] - 1))
    means = sums / np.outer(sizes, sizes)
    np.fill_diagonal(means, -np.inf)
    outside = means.max(axis=1) if len(groups) > 1 else np.zeros(1)
    return float((sizes / n * (inside - outside)).sum())


Linkage = str | Callable[[np.ndarray, list[int], list[int]], float]


def _between(linkage: Linkage, sim: np.ndarray, x: list[int], y: list[int]) -> float:
    """The similarity of two clusters from its definition."""
    if callable(linkage):
        return linkage(sim, x, y)
    block = sim[np.ix_(x, y)]
    return float({"single": block.max, "complete": block.min, "average": block.mean}[linkage]())


class _Rows:
    """A symmetric matrix over clusters, of which each row's first largest entry off the diagonal is known."""

    def __init__(self, m: np.ndarray) -> None:
        self.m = m
        np.fill_diagonal(m, -np.inf)
        self.at = m.argmax(axis=1)
        self.top = m[np.arange(len(m)), self.at]

    def merge(self, x: int, y: int, row: np.ndarray, alive: np.ndarray) -> None:
        """``row`` becomes that of ``x``; ``y`` is gone, as ``alive`` says."""
        row = np.where(alive, row, -np.inf)
        row[x] = -np.inf
        m, at, top = self.m, self.at, self.top
        m[x, :] = m[:, x] = row
        m[y, :] = m[:, y] = -np.inf
        top[y] = -np.inf
        stale = alive & ((at == x) | (at == y))
        stale[x] = True
        nearer = alive & ~stale & ((row > top) | ((row == top) & (x < at)))
        at[nearer], top[nearer] = x, row[nearer]
        rows = np.flatnonzero(stale)
        at[rows] = m[rows].argmax(axis=1)
        top[rows] = m[rows, at[rows]]


class _MeanGap:
    """``mean_gap`` kept up to date while clusters merge."""

    def __init__(self, sim: np.ndarray, singleton_intra: float) -> None:
        self.sums, self.sizes, self.alone = sim.copy(), np.ones(len(sim)), singleton_intra
        self.outside = _Rows(sim.copy())

    def merge(self, x: int, y: int, alive: np.ndarray) -> None:
        sums, sizes = self.sums, self.sizes
        row = sums[x] + sums[y]
        row[x] = sums[x, x] + sums[y, y] + 2 * sums[x, y]
        sums[x, :] = sums[:, x] = row
        sizes[x] += sizes[y]
        self.outside.merge(x, y, row / (sizes[x] * sizes), alive)

    def score(self, alive: np.ndarray) -> float:
        sizes = self.sizes[alive]
        inside = np.where(sizes > 1, np.diag(self.sums)[alive] / np.maximum(sizes * (sizes - 1), 1), self.alone)
        outside = self.outside.top[alive] if len(sizes) > 1 else np.zeros(1)
        return float((sizes / sizes.sum() * (inside - outside)).sum())


def _after(items: list[str], merges: list[tuple[int, int]], steps: int) -> Labels:
    """The labels after the first ``steps`` merges."""
    groups = {i: [x] for i, x in enumerate(items)}
    for x, y in merges[:steps]:
        groups[x] += groups.pop(y)
    return canonical(groups.values())


def agglomerate(items: list[str], pairs: Iterable[tuple[str, str, float]], linkage: Linkage = "single", quality: str | Callable = "mean_gap", singleton_intra: float = 0.0, stop: int | float | None = None) -> Clustering:
    """Merges the likest clusters until one is left and returns the best version.

    ``quality``: ``mean_gap``, ``elbow``, ``gap``, ``stability``, or a function of (similarities, groups). ``stop``: a number of clusters
    (int) or a least similarity (float) to cut at instead. Ties: the pair that comes first in the order of ``items``, then the earlier version.
    """
    items = list(dict.fromkeys(items))
    if not items:
        return Clustering({}, 0.0)
    sim = dense(items, pairs)
    groups: dict[int, list[int]] = {i: [i] for i in range(len(items))}
    alive, sizes = np.ones(len(items), bool), np.ones(len(items))
    between = sim.copy()
    order = _Rows(np.round(between, DIGITS))  # rows are clusters by smallest member, so the first largest is the rule's
    gap = None if callable(quality) else _MeanGap(sim, singleton_intra)
    score = lambda: gap.score(alive) if gap else quality(sim, list(groups.values()))
    merges: list[tuple[int, int]] = []
    made = lambda steps: lambda: _after(items, merges, steps)
    trace = [Version(len(items), score(), made(0))]
    while len(groups) > 1:
        x = int(np.argmax(order.top))
        x, y = sorted((x, int(order.at[x])))
        level = float(between[x, y])
        alive[y] = False
        if callable(linkage):
            row, both = np.zeros(len(items)), groups[x] + groups[y]
            for z in groups:
                if z not in (x, y):
                    row[z] = _between(linkage, sim, both, groups[z])
        elif linkage == "average":
            row = (sizes[x] * between[x] + sizes[y] * between[y]) / (sizes[x] + sizes[y])
        else:
            row = (np.maximum if linkage == "single" else np.minimum)(between[x], between[y])
        between[x, :] = between[:, x] = row
        sizes[x] += sizes[y]
        order.merge(x, y, np.round(row, DIGITS), alive)
        if gap:
            gap.merge(x, y, alive)
        groups[x] = sorted(groups[x] + groups.pop(y))
        merges.append((x, y))
        trace.append(Version(len(groups), score(), made(len(merges)), level))
    if stop is not None:
        if isinstance(stop, float):
            cut = max(i for i, v in enumerate(trace) if i == 0 or v.merged_at >= stop)
        else:
            cut = next(i for i, v in enumerate(trace) if v.clusters == max(1, stop))
        return Clustering(trace[cut].labels, trace[cut].quality, trace)
    best = {"elbow": elbow, "gap": lambda t: gap_statistic(t, items, sim, linkage), "stability": lambda t: stability(t, items, sim, linkage)}.get(quality if isinstance(quality, str) else "", first_best)(trace)
    return Clustering(trace[best].labels, trace[best].quality, trace)


def first_best(trace: list[Version]) -> int:
    scores = [round(v.quality, DIGITS) for v in trace]
    return scores.index(max(scores))


def elbow(trace: list[Version]) -> int:
    """The version before the largest drop of the merge similarity."""
    levels = [v.merged_at for v in trace[1:]]
    if len(levels) < 2:
        return 0
    drops = [levels[i] - levels[i + 1] for i in range(len(levels) - 1)]
    return drops.index(max(drops)) + 1


def _shuffled(sim: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    at = np.triu_indices(len(sim), 1)
    out = np.zeros_like(sim)
    out[at] = rng.permutation(sim[at])
    return out + out.T


def gap_statistic(trace: list[Version], items: list[str], sim: np.ndarray, linkage: Linkage, references: int = 5, seed: int = 3) -> int:
    """The version whose quality exceeds most the mean quality of merging the same similarities dealt at random."""
    rng, mean = np.random.default_rng(seed), np.zeros(len(trace))
    for _ in range(references):
        other = _shuffled(sim, rng)
        pairs = [(items[i], items[j], other[i, j]) for i in range(len(items)) for j in range(i)]
        mean += [v.quality for v in agglomerate(items, pairs, linkage).trace]
    gaps = [round(v.quality - m / references, DIGITS) for v, m in zip(trace, mean, strict=True)]
    return gaps.index(max(gaps))


def stability(trace: list[Version], items: list[str], sim: np.ndarray, linkage: Linkage, folds: int = 5, seed: int = 3) -> int:
    """The version (with 2 clusters or more) that comes back best, by pair agreement, when a fifth of the items is left out."""
    rng = np.random.default_rng(seed)
    fold = rng.permutation(len(items)) % folds
    agreement = np.zeros(len(trace))
    for f in range(folds):
        kept = [i for i in range(len(items)) if fold[i] != f]
        names = [items[i] for i in kept]
        part = {v.clusters: v.labels for v in agglomerate(names, [(items[i], items[j], sim[i, j]) for i in kept for j in kept if j < i], linkage).trace}
        for k, v in enumerate(trace):
            other, own = part.get(min(v.clusters, len(kept))), v.labels
            if other and len(names) > 1:
                same = [(own[a] == own[b]) == (other[a] == other[b]) for a in names for b in names if a < b]
                agreement[k] += np.mean(same)
    scores = [round(a, DIGITS) if 1 < v.clusters < len(items) else -1.0 for a, v in zip(agreement, trace, strict=True)]
    return scores.index(max(scores))


# ---------------------------------------------------------------- graphs

Edge = tuple[str, str]


def neighbours(items: Iterable[str], edges: Iterable[Edge]) -> dict[str, list[str]]:
    out: dict[str, set[str]] = {x: set() for x in items}
    for u, v in edges:
        if u != v:
            out[u].add(v)
            out[v].add(u)
    return {x: sorted(ys) for x, ys in sorted(out.items())}


def connected(items: Iterable[str], edges: Iterable[Edge]) -> list[list[str]]:
    near = neighbours(items, edges)
    seen: set[str] = set()
    out = []
    for x in near:
        if x not in seen:
            part, todo = [], [x]
            seen.add(x)
            while todo:
                y = todo.pop()
                part.append(y)
                fresh = [z for z in near[y] if z not in seen]
                seen.update(fresh)
                todo += fresh
            out.append(sorted(part))
    return out


def shares_from(source: str, near: dict[str, list[str]]) -> tuple[dict[Edge, float], dict[str, float]]:
    """For shortest paths from ``source``: the share that crosses each edge and that passes each vertex, summed over targets."""
    far, paths, order, queue = {source: 0}, {source: 1.0}, [], deque([source])
    while queue:
        x = queue.popleft()
        order.append(x)
        for y in near[x]:
            if y not in far:
                far[y], paths[y] = far[x] + 1, 0.0
                queue.append(y)
            if far[y] == far[x] + 1:
                paths[y] += paths[x]
    due = dict.fromkeys(order, 0.0)
    edges: dict[Edge, float] = {}
    for y in reversed(order):
        for x in near[y]:
            if far[x] == far[y] - 1:
                part = paths[x] / paths[y] * (1 + due[y])
                due[x] += part
                edges[min(x, y), max(x, y)] = part
    due.pop(source)
    return edges, due


def betweenness(items: Iterable[str], edges: Iterable[Edge]) -> tuple[dict[Edge, float], dict[str, float]]:
    """Of each edge and each vertex, over unordered pairs; end points do not count as passed."""
    near = neighbours(items, edges)
    on_edges = dict.fromkeys(((x, y) for x in near for y in near[x] if x < y), 0.0)
    on_items = dict.fromkeys(near, 0.0)
    for s in near:
        e, v = shares_from(s, near)
        for k, x in e.items():
            on_edges[k] += x / 2
        for k, x in v.items():
            on_items[k] += x / 2
    return on_edges, on_items


def busiest_edge(items: list[str], edges: list[Edge]) -> list[Edge]:
    """The edge of greatest betweenness, the first by name among equals."""
    scores, _ = betweenness(items, edges)
    return [min(scores, key=lambda e: (-round(scores[e], DIGITS), e))]


def fiedler(items: list[str], edges: Iterable[Edge]) -> tuple[float, dict[str, float]]:
    """The second smallest eigenvalue of a connected graph's Laplacian and its vector, the first non-zero entry by name being positive."""
    near = neighbours(items, edges)
    names = list(near)
    at = {x: i for i, x in enumerate(names)}
    lap = np.zeros((len(names), len(names)))
    for x in names:
        lap[at[x], at[x]] = len(near[x])
        for y in near[x]:
            lap[at[x], at[y]] = -1
    values, vectors = np.linalg.eigh(lap)
    v = vectors[:, 1]
    lead = next((x for x in v if abs(x) > 1e-9), 1.0)
    v = v if lead > 0 else -v
    return float(values[1]), dict(zip(names, v.tolist(), strict=True))


def spectral_cut(items: list[str], edges: list[Edge], zero_side: str = "negative") -> list[Edge]:
    """The edges between the two signs of the vector in the component of most vertices (then by name) that has an edge."""
    parts = sorted((p for p in connected(items, edges) if len(p) > 1), key=lambda p: (-len(p), p))
    part = parts[0]
    inside = [e for e in edges if e[0] in set(part)]
    _, v = fiedler(part, inside)
    positive = {x for x in part if v[x] > 1e-9 or (zero_side == "positive" and abs(v[x]) <= 1e-9)}
    cut = [e for e in inside if (e[0] in positive) != (e[1] in positive)]
    return cut or inside[:1]


def link_quality(items: Iterable[str], edges: list[Edge], labels: Labels) -> float:
    """Sum over clusters of (share of edges inside - squared share of edges that touch it)."""
    if not edges:
        return 0.0
    inside: dict[str, int] = {}
    touching: dict[str, int] = {}
    for u, v in edges:
        for c in {labels[u], labels[v]}:
            touching[c] = touching.get(c, 0) + 1
        if labels[u] == labels[v]:
            inside[labels[u]] = inside.get(labels[u], 0) + 1
    return sum(inside.get(c, 0) / len(edges) - (t / len(edges)) ** 2 for c, t in touching.items())


def degree_quality(items: Iterable[str], edges: list[Edge], labels: Labels) -> float:
    """The same with a cluster's share of edge ends instead of the edges that touch it."""
    if not edges:
        return 0.0
    inside: dict[str, float] = {}
    ends: dict[str, float] = {}
    for u, v in edges:
        for x in (u, v):
            ends[labels[x]] = ends.get(labels[x], 0) + 0.5
        if labels[u] == labels[v]:
            inside[labels[u]] = inside.get(labels[u], 0) + 1
    return sum(inside.get(c, 0) / len(edges) - (t / len(edges)) ** 2 for c, t in ends.items())


PICKERS: dict[str, Callable[..., list[Edge]]] = {"betweenness": busiest_edge, "spectral": spectral_cut}
GRAPH_QUALITIES: dict[str, Callable[..., float]] = {"link": link_quality, "degree": degree_quality}


class _Parts:
    """Picks the busiest edge of all components; betweenness is made anew only in the component that has lost an edge."""

    def __init__(self, items: list[str], edges: list[Edge]) -> None:
        self.held: list[tuple[float, Edge, list[str], list[Edge]]] = []
        self._add(items, edges)

    def _add(self, items: list[str], edges: list[Edge]) -> None:
        for part in connected(items, edges):
            if len(part) > 1:
                own = set(part)
                inside = [e for e in edges if e[0] in own]
                scores, _ = betweenness(part, inside)
                e = min(scores, key=lambda e: (-round(scores[e], DIGITS), e))
                self.held.append((-round(scores[e], DIGITS), e, part, inside))

    def __call__(self, items: list[str], edges: list[Edge]) -> list[Edge]:
        first = min(self.held, key=lambda p: p[:2])
        self.held.remove(first)
        self._add(first[2], [e for e in first[3] if e != first[1]])
        return [first[1]]


def divide(items: list[str], edges: Iterable[Edge], picker: str | Callable = "betweenness", quality: str | Callable = "link") -> Clustering:
    """Removes the picked edges until none is left and returns the best version; quality refers to the original graph."""
    items, whole = sorted(items), sorted({(min(e), max(e)) for e in edges if e[0] != e[1]})
    pick = _Parts(items, whole) if picker == "betweenness" else PICKERS[picker] if isinstance(picker, str) else picker
    score = GRAPH_QUALITIES[quality] if isinstance(quality, str) else quality
    left, trace = list(whole), []
    while True:
        labels = canonical(connected(items, left))
        if trace and labels == trace[-1].labels:  # the same version again
            trace.append(trace[-1])
        else:
            trace.append(Version(len(set(labels.values())), score(items, whole, labels), labels))
        if not left:
            break
        gone = set(pick(items, left))
        left = [e for e in left if e not in gone]
    best = first_best(trace)
    return Clustering(trace[best].labels, trace[best].quality, trace)
