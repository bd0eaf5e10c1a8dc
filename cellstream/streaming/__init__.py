"""Structured Streaming execution of sheets."""
