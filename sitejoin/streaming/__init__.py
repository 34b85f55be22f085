"""Structured Streaming forms of the reducers and of counter monitoring."""
