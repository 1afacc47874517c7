"""Lazy tree-pattern queries over documents with embedded calls, on Spark DataFrames."""
