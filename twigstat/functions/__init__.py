"""Twig algebra and estimators as plain values and functions."""
