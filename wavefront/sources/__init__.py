"""Readers and writers of edge lists and per-vertex results."""

from .readers import read_edges, table
from .writers import write_edges, write_state

__all__ = ["read_edges", "table", "write_edges", "write_state"]
