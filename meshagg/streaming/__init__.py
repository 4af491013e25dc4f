"""Continuous aggregation with Structured Streaming."""
