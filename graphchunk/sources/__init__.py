"""Readers of the input tables."""

from .tables import load, table_path

__all__ = ["load", "table_path"]
