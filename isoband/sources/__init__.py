"""Readers and writers."""

from isoband.sources.tables import table

__all__ = ["table"]
