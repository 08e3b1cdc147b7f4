"""Geospatial relation mining on Spark DataFrames."""
