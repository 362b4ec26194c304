"""Structured Streaming: matching, deduplication, intervals, windows, drift."""
