"""Structured Streaming: windowed cubes and online requests."""
