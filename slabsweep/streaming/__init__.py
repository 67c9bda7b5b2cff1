"""Streaming queries over events."""
