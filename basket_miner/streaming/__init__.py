"""Structured Streaming queries over events."""
