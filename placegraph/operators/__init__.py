"""Candidate search, prediction, refinement and measures on DataFrames."""
