"""Subsetting of large multi-dimensional arrays where they are stored, on Spark."""
