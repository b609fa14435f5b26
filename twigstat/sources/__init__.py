"""Readers that turn tables and pages into forests."""
