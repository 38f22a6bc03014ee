"""Structured Streaming: the progressive join over bands that arrive as files, and operators on event streams."""

from isoband.streaming.symmetric import band_stream, released, released_by_marks, symmetric_join

__all__ = ["band_stream", "released", "released_by_marks", "symmetric_join"]
