"""Builders, merges, set expressions over sketches, and the baselines beside them."""
