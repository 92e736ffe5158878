"""Searches, constrained queries, heuristics, parallel forms, baselines and measures."""
