"""Structured Streaming forms of the matchers."""
