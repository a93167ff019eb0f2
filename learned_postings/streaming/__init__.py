"""Structured Streaming: update ingest, windows, stateful buffers."""
