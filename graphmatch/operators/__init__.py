"""Indexes, candidates, scoring, search, learning, baselines and measures."""
