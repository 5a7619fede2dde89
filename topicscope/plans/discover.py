"""From a catalog to topics: representations, base clusterers, the aggregation tree, weights, representatives."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import represent
from ..operators.clustering import Clustering, Labels, agglomerate, divide
from ..operators.ensemble import Labelled, Node, aggregate_tree, build_tree, flat_tree
from ..operators.profile import mask_columns, profile_columns, value_counts
from ..operators.topics import label_topics, representatives
from ..sources.catalog import Catalog

Pairs = list[tuple[str, str, float]]


@dataclass
class RunStats:
    """What a run cost: jobs' seconds, rows of tables that were scanned, pairs compared, versions scored."""

    seconds: dict[str, float] = field(default_factory=dict)
    rows: int = 0
    comparisons: int = 0
    rounds: int = 0


@dataclass
class Model:
    """A catalog's representations, as far as they have been asked for; all of catalog size."""

    catalog: Catalog
    masked: bool = False
    sketched: bool = False
    stats: RunStats = field(default_factory=RunStats)
    held: dict[str, Pairs | list[tuple[str, str]]] = field(default_factory=dict)

    @property
    def items(self) -> list[str]:
        return sorted(self.catalog.tables)

    def pairs(self, representation: str) -> Pairs:
        if representation not in self.held:
            began = time.perf_counter()
            kind, make = REPRESENTATIONS[representation]
            rows = make(self).collect()  # tables x tables at most
            self.held[representation] = [tuple(r) for r in rows]
            self.stats.seconds[representation] = time.perf_counter() - began
            self.stats.comparisons += len(rows)
        return self.held[representation]

    def edges_frame(self) -> DataFrame:
        return self.catalog.spark.createDataFrame(self.pairs("references"), "u string, v string")


def _mask(model: Model) -> DataFrame | None:
    return mask_columns(profile_columns(model.catalog, exact=True)) if model.masked else None


#: name -> (kind, how to make its pairs)
REPRESENTATIONS: dict[str, tuple[str, Callable[[Model], DataFrame]]] = {
    "names": ("vector", lambda m: represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(m.catalog)))),
    "table_names": ("vector", lambda m: represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(m.catalog, ("table",))))),
    "texts": ("vector", lambda m: represent.vector_similarity(represent.weight_tokens(represent.schema_tokens(m.catalog, ("table", "column", "value"))))),
    "values": ("value", lambda m: represent.similarity_of_values(m.catalog, masked=_mask(m), sketched=m.sketched)),
    "references": ("graph", lambda m: represent.linkage_graph(represent.find_references(m.catalog))),
}
#: algorithm -> how to cluster a model by a representation
ALGORITHMS: dict[str, Callable[[Model, str], Clustering]] = {
    **{x: (lambda m, r, x=x: agglomerate(m.items, m.pairs(r), x)) for x in ("single", "complete", "average")},
    **{x: (lambda m, r, x=x: divide(m.items, m.pairs(r), x)) for x in ("betweenness", "spectral")},
}


def register_representation(name: str, kind: str, make: Callable[[Model], DataFrame]) -> None:
    """A new way to describe a catalog; ``make`` gives pairs (a, b, sim), or edges (u, v) for the kind ``graph``."""
    REPRESENTATIONS[name] = (kind, make)


def register_clusterer(name: str, run: Callable[[Model, str], Clustering]) -> None:
    ALGORITHMS[name] = run


@dataclass(frozen=True)
class Clusterer:
    """A base clusterer: a representation with an algorithm."""

    representation: str
    algorithm: str

    @property
    def name(self) -> str:
        return f"{self.representation}_{self.algorithm}"

    @property
    def kind(self) -> str:
        return REPRESENTATIONS[self.representation][0]

    def run(self, model: Model) -> Clustering:
        result = ALGORITHMS[self.algorithm](model, self.representation)
        model.stats.rounds += len(result.trace)
        return result


EIGHT = tuple(Clusterer(r, a) for r, algorithms in (("names", ("single", "complete", "average")), ("values", ("single", "complete", "average")), ("references", ("betweenness", "spectral"))) for a in algorithms)


def make_clusterers(spec: list[tuple[str, str]]) -> list[Clusterer]:
    """Clusterers from (representation, algorithm) names; unknown names are refused."""
    for r, a in spec:
        if r not in REPRESENTATIONS or a not in ALGORITHMS:
            raise ValueError(f"unknown clusterer {r}, {a}")
    return [Clusterer(r, a) for r, a in spec]


def run_clusterers(model: Model, clusterers: tuple[Clusterer, ...] = EIGHT) -> Labelled:
    """All base clusterers; representations are made side by side, each once, from one scan of the tables."""
    if any(c.representation in ("values", "references") for c in clusterers) and not model.sketched:
        began, known = time.perf_counter(), "value_counts" in model.catalog.held
        rows = value_counts(model.catalog).where("cid < 0").agg(F.sum("n")).first()[0] or 0
        if not known:
            model.stats.rows += rows
            model.stats.seconds["value_counts"] = time.perf_counter() - began
    with ThreadPoolExecutor(max_workers=4) as pool:
        list(pool.map(model.pairs, dict.fromkeys(c.representation for c in clusterers)))
    return {c.name: c.run(model).labels for c in clusterers}


@dataclass
class Discovery:
    """Labels of every base clusterer and aggregation, and the tree's root."""

    model: Model
    results: Labelled
    root: str

    @property
    def labels(self) -> Labels:
        return self.results[self.root]

    def frame(self) -> DataFrame:
        """clusterer, tab, cluster of everything that was made."""
        rows = [(k, t, c) for k, x in self.results.items() for t, c in sorted(x.items())]
        return self.model.catalog.spark.createDataFrame(rows, "clusterer string, tab string, cluster string")

    def topics(self) -> DataFrame:
        """tab, topic: each table with its topic, called by the topic's most central table."""
        labels = represent.labels_frame(self.model.catalog.spark, self.labels)
        return label_topics(labels, self.model.edges_frame())

    def representatives(self, r: int = 1) -> DataFrame:
        return representatives(represent.labels_frame(self.model.catalog.spark, self.labels), self.model.edges_frame(), r)


def nodes(clusterers: tuple[Clusterer, ...] = EIGHT) -> list[Node]:
    return [Node(c.name, c.kind, c.representation) for c in clusterers]


def discover(model: Model, levels: int = 2, boosted: bool | str = True, clusterers: tuple[Clusterer, ...] = EIGHT, base: Labelled | None = None, **boosting) -> Discovery:
    """One-level or two-level aggregation; its last step is boosted or not, or every step is (``"everywhere"``). Boosted with two levels is the default system."""
    base = base or run_clusterers(model, clusterers)
    tree = build_tree(nodes(clusterers)) if levels > 1 else flat_tree(nodes(clusterers))
    results: Labelled = {}
    aggregate_tree(tree, base, boosted, results=results, **boosting)
    return Discovery(model, results, tree.name)


def discover_topics(catalog: Catalog, masked: bool = False, sketched: bool = False) -> Discovery:
    return discover(Model(catalog, masked, sketched))


_models: dict[tuple, Model] = {}
_bases: dict[tuple, Labelled] = {}


def shared_model(spark, folder: str, which: str, masked: bool = False) -> Model:
    """A model that several reports on the same tables use; its pairs are of catalog size."""
    from ..sources.catalog import derived

    key = (spark.sparkContext.applicationId, folder, which, masked)
    if key not in _models:
        _models[key] = Model(derived(spark, folder, which), masked)
    return _models[key]


def shared_base(spark, folder: str, which: str, masked: bool = False) -> tuple[Model, Labelled]:
    key = (spark.sparkContext.applicationId, folder, which, masked)
    model = shared_model(spark, folder, which, masked)
    if key not in _bases:
        _bases[key] = run_clusterers(model)
    return model, _bases[key]


def forget() -> None:
    """Drops what ``shared_model`` and ``shared_base`` hold, so that a run can be timed from its start."""
    _models.clear()
    _bases.clear()
