"""Exact uniform sampling from acyclic joins under run-time equality conditions, on Spark DataFrames."""
