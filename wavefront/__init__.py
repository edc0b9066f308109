"""Frontier analytics on Spark."""
