"""Structured Streaming ingest of returns."""
