"""Readers with declared schemas, and a place for intermediate tables."""

from .scratch import discard, materialize, scratch_dir
from .tables import SCHEMAS, read_events_stream, read_table, rows

__all__ = ["SCHEMAS", "discard", "materialize", "read_events_stream", "read_table", "rows", "scratch_dir"]
