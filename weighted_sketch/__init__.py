"""Mergeable sketches of weighted sets: builders, estimators and set expressions for Spark."""
