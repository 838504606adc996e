"""Correlation analytics over annotated tables, expressed on Spark DataFrames."""
