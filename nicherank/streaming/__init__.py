"""Structured Streaming: event windows and incremental index state."""
