"""Scalar scores and user functions."""
