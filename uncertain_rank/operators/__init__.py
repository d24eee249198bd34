"""Operators on uncertain objects: DataFrames in, DataFrames out.

Columns used throughout: object_id LONG, center ARRAY<DOUBLE>, radius DOUBLE
(regions); query_id INT, weights ARRAY<DOUBLE>, k INT (preferences); s_lo, s_hi
DOUBLE (score intervals).
"""
