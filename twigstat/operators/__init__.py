"""Distributed methods: exact counts, summaries, estimates, pruning, baselines, measures."""
