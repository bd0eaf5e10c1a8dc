"""Readers, replay, sinks."""
