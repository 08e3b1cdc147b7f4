"""Column-level functions: geometry, text, vector expressions."""
