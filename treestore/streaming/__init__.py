"""Incremental ingest and windowed counts over record streams."""
