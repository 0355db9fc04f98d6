"""Runs, pruning, enumeration and baselines."""
