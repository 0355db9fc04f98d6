"""Streaming matrices and re-mining."""
