"""User functions: reducers, table functions and Arrow functions around the operators."""

from .udfs import connect_udfs, popcount, second_largest

__all__ = ["connect_udfs", "popcount", "second_largest"]
