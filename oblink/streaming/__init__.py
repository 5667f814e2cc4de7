"""Structured Streaming forms of blocking, linkage and windowed counts."""
