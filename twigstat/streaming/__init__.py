"""Upkeep of a summary from a stream."""
