"""Monitors of unbounded streams, with Structured Streaming."""
