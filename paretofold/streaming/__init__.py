"""Arriving shards and moving fronts with Structured Streaming."""

from .admit import MovingFronts, StreamingCores, front_by_session, front_by_window

__all__ = ["MovingFronts", "StreamingCores", "front_by_session", "front_by_window"]
