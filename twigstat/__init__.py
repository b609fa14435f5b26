"""Twig-count estimation over very large labelled trees, on Spark DataFrames."""
