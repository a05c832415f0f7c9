"""Keyword expansion over large document collections, on Spark DataFrames."""
