"""Structured Streaming: edges from events, incremental closure, windows."""
