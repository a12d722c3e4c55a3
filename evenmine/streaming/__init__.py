"""Structured Streaming forms of the basket operators."""
