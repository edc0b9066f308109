"""Data-parallel blocks and the frontier operators composed from them."""
