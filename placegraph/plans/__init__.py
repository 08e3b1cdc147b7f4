"""Inspection of physical plans."""
