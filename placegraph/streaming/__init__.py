"""Incremental forms of the methods as structured streams."""
