"""Structured Streaming queries over events, and incremental clustering."""
