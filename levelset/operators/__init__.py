"""Searches, layouts, baselines, measures and applications on graphs."""
