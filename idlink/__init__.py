"""Identifier-first linkage of entity pages on Spark DataFrames."""
