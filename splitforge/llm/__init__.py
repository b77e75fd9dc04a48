"""Operators of a training-data pipeline (tokens, quality, search, dedup, mixing).

Nothing outside this folder imports it; ``__spark_entry__`` adds its queries
only when it can be imported.
"""
