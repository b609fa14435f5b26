"""Experiments, query planning and the DuckDB statements that check them."""
