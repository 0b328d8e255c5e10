"""Structured Streaming pipelines on events."""
