"""The worked example: nine tables of an invoice database, as far as its facts are printed.

Fixed values, to be compared with.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("InvoiceStatus", "InvoiceTerm", "Invoice", "InvoiceItem", "Shipment", "ShipmentMethod", "Product", "ProductCategory", "Category")
#: Clusters that three base clusterers and their aggregation give, in the order of TABLES.
LABELS = {
    "B1": (1, 1, 1, 1, 2, 2, 3, 3, 4),
    "B2": (1, 1, 1, 1, 2, 2, 3, 3, 3),
    "B3": (1, 1, 1, 2, 2, 2, 3, 3, 3),
    "Meta": (1, 1, 1, 1, 2, 2, 3, 3, 3),
}
EDGES = (
    ("InvoiceStatus", "Invoice"), ("InvoiceTerm", "Invoice"), ("InvoiceItem", "Invoice"), ("InvoiceItem", "Shipment"),
    ("Shipment", "ShipmentMethod"), ("InvoiceItem", "Product"), ("Product", "ProductCategory"), ("ProductCategory", "Category"),
)
#: Column likeness of two tables with two columns each.
JACCARD = (("InvoiceStatus", "InvoiceID", "InvoiceTerm", "InvoiceID", 0.75), ("InvoiceStatus", "InvoiceID", "InvoiceTerm", "TermType", 0.2), ("InvoiceStatus", "StatusCode", "InvoiceTerm", "TermType", 0.15))
#: Eight clusterers: (name, representation, kind, algorithm).
CLUSTERERS = (
    ("Bv1", "names", "vector", "single"), ("Bv2", "names", "vector", "complete"), ("Bv3", "names", "vector", "average"), ("Bs1", "values", "value", "single"),
    ("Bs2", "values", "value", "complete"), ("Bs3", "values", "value", "average"), ("Bg1", "references", "graph", "betweenness"), ("Bg2", "references", "graph", "spectral"),
)


def labelled(which: tuple[str, ...] = ("B1", "B2", "B3")) -> dict[str, dict[str, str]]:
    """Each clusterer's labels, clusters called by their smallest table."""
    out = {}
    for b in which:
        of = dict(zip(TABLES, LABELS[b], strict=True))
        out[b] = {t: min(x for x in TABLES if of[x] == of[t]) for t in TABLES}
    return out


def labels_frame(spark: SparkSession, which: tuple[str, ...] = ("B1", "B2", "B3")) -> DataFrame:
    rows = [(b, t, c) for b, x in labelled(which).items() for t, c in x.items()]
    return spark.createDataFrame(rows, "clusterer string, tab string, cluster string")


def edges_frame(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([tuple(sorted(e)) for e in EDGES], "u string, v string")


def vertices_frame(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(t,) for t in TABLES], "tab string")


def jaccard_frame(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(JACCARD), "t1 string, c1 string, t2 string, c2 string, jaccard double")
