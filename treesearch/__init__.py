"""Exhaustive branch-and-bound search over DataFrames, in rounds."""
