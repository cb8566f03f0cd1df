"""Adaptive range layout at ingest, range queries over it, and training-data operators, on Spark DataFrames."""
