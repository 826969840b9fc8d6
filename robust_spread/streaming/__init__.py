"""Structured Streaming forms of the one-scan method."""
