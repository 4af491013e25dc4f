"""Readers with explicit schemas, sinks, and a simulated sensor source."""
