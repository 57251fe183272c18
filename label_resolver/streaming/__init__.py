"""Structured Streaming forms of the resolution."""
