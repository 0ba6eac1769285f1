"""Streams: sessions become documents as event time closes them."""

from treematch.streaming.incremental import encode_incrementally
from treematch.streaming.sessions import closed_days, encode_days, late_rows, match_closed_days, session_documents

__all__ = ["closed_days", "encode_days", "encode_incrementally", "late_rows", "match_closed_days", "session_documents"]
