"""Columns: hash draws, variates, estimators, costs, and user functions."""
