"""Structured Streaming forms of the path machine."""
