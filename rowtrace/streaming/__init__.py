"""Windows over streams, with what was really aggregated kept for tracing."""

from .windows import IndexedLoad, session_step, sliding_steps, source_stream, stream_load, tumbling_step

__all__ = ["IndexedLoad", "session_step", "sliding_steps", "source_stream", "stream_load", "tumbling_step"]
