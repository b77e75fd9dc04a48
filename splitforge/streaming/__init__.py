"""Structured Streaming: indexing on arrival."""
