"""Training-data operators: ten self-contained modules, each with its own query.

Nothing outside this folder imports it.  Every module exposes a general operator
plus a thin ``query`` that applies it to the given tables with production settings.
"""
