"""Structured Streaming: watched patterns and windowed item counts."""
