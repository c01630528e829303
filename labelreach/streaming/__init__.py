"""Structured Streaming around the index."""
