"""Operators of a large-scale training-data pipeline, each on plain DataFrames.

Nothing outside this package (and the pipeline script at the repository top)
imports it; ``llm.registry`` offers the queries and their SQL.
"""
