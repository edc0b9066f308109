"""Frontier plans: a small intermediate form, its rewrites, its lowering and the loop that runs it."""
