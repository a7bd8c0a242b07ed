"""Structured Streaming: run formation and power traces."""
