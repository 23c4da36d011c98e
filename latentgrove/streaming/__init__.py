"""Structured Streaming versions of the request operators."""
