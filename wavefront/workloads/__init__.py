"""Every query of the library by key, with its SQL."""

from . import graph_queries, relational_queries
from .catalog import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "graph_queries", "relational_queries"]
