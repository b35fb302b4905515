"""Structured Streaming around the method."""
