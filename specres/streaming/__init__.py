"""Streams of rows to streams of frames, and windows over streams."""

from specres.streaming.blocks import encode_stream, stream_session, stream_sliding, stream_tumbling

__all__ = ["encode_stream", "stream_session", "stream_sliding", "stream_tumbling"]
