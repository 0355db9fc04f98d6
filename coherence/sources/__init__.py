"""Matrices from tables, files, streams and a generator."""

from .io import load, load_stream

__all__ = ["load", "load_stream"]
