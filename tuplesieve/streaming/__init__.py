"""Structured Streaming around the indexes."""
