"""Ticks over Structured Streaming."""
