"""Structured Streaming around the archive."""
