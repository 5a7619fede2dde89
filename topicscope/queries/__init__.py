"""All queries of the library with the SQL that checks them."""

from . import clusters, model, relational, topics
from .registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "clusters", "model", "relational", "topics"]
