"""Streams: loading new rows into fragments, late rows, and state by fragment."""

from .ingest import counts_by_fragment, fragment_stream, ingest, late_rows, replay_windows

__all__ = ["counts_by_fragment", "fragment_stream", "ingest", "late_rows", "replay_windows"]
