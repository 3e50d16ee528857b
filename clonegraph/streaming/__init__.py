"""Structured Streaming: windowed counts, deduplication, and forest maintenance by micro-batch."""
