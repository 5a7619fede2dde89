"""The printed numbers of the invoice example."""

import pytest

from topicscope.functions import invoice
from topicscope.operators import clustering, ensemble
from topicscope.plans import discover
from topicscope.queries import QUERIES

TABLES = list(invoice.TABLES)


def test_betweenness():
    edges, items = clustering.betweenness(TABLES, invoice.EDGES)
    assert edges["InvoiceItem", "Product"] == 18 and edges["Invoice", "InvoiceItem"] == 18 and edges["InvoiceItem", "Shipment"] == 14 and edges["Invoice", "InvoiceTerm"] == 8
    assert {t: v for t, v in items.items() if v} == {"InvoiceItem": 21, "Invoice": 13, "Product": 12, "Shipment": 7, "ProductCategory": 7}


def test_divisive_clusterer():
    result = clustering.divide(TABLES, invoice.EDGES)
    assert result.labels == invoice.labelled(("B3",))["B3"] and round(result.quality, 4) == 0.2188
    assert [round(v.quality, 4) for v in result.trace[:4]] == [0, 0.1719, 0.2188, 0.0781]


def test_spectral_split():
    value, v = clustering.fiedler(TABLES, invoice.EDGES)
    assert round(value, 4) == 0.2217 and {t for t in TABLES if v[t] * v["Product"] > 0} == {"Product", "ProductCategory", "Category"}


def test_meta_clusterer_is_the_best_partition():
    inputs, meta = invoice.labelled(), invoice.labelled(("Meta",))["Meta"]
    total, best = ensemble.best_partition(inputs)
    result = ensemble.meta_cluster(inputs)
    assert total == 7 and best == [meta] and result.labels == meta and round(result.quality, 4) == 0.7963
    assert [round(v.quality, 4) for v in result.trace] == [-0.9259, -0.7037, -0.4815, -0.1111, 0.1852, 0.537, 0.7963, 0.5556, 0.25]
    assert [ensemble.distance(meta, inputs[k]) for k in ("B1", "B2", "B3")] == [2, 0, 5]


def test_boosting():
    inputs = invoice.labelled()
    assert {k: round(v, 2) for k, v in ensemble.psi_scores(inputs).items()} == {"B1": 0.8, "B2": 1.0, "B3": 0.7}
    rho = {(a, b): round(ensemble.correlation(inputs[a], inputs[b]), 2) for a, b in (("B1", "B2"), ("B1", "B3"), ("B2", "B3"))}
    assert rho == {("B1", "B2"): 0.86, ("B1", "B3"): 0.46, ("B2", "B3"): 0.64}
    weights = ensemble.boost(inputs)
    assert weights == {"B1": 1, "B2": 2, "B3": 1}
    again = ensemble.meta_cluster(inputs, weights)
    assert again.labels == invoice.labelled(("Meta",))["Meta"] and round(again.quality, 4) == 0.8472


def test_tree():
    nodes = [ensemble.Node(n, k, r) for n, r, k, _ in invoice.CLUSTERERS]
    tree = ensemble.build_tree(nodes)
    assert ensemble.tree_level(tree) == 2 and len(tree.children) == 3 and ensemble.tree_level(ensemble.flat_tree(nodes)) == 1
    two = [ensemble.Node("a", "vector", "names"), ensemble.Node("b", "vector", "table_names"), ensemble.Node("c", "graph", "references"), ensemble.Node("d", "vector", "names")]
    assert ensemble.tree_level(ensemble.build_tree(two)) == 3


@pytest.mark.parametrize("key", ["m12_tokens_worked", "m19_matching_worked", "m20_similarity_worked", "c02_worked_single_link", "c03_worked_complete_link", "t03_worked_representatives", "x01_worked_comparisons", "w10_invoice_end_to_end"])
def test_queries_that_need_no_tables(spark, small, key):
    import duckdb

    from topicscope.queries import ORACLES

    want = sorted(duckdb.connect().execute(ORACLES[key]).fetchall(), key=str)
    frame = QUERIES[key](spark, small)
    names = [x[0] for x in duckdb.connect().execute(f"DESCRIBE {ORACLES[key]}").fetchall()]
    assert sorted((tuple(r[n] for n in names) for r in frame.collect()), key=str) == want


def test_the_eight():
    assert len(discover.EIGHT) == 8 and len({c.name for c in discover.EIGHT}) == 8
