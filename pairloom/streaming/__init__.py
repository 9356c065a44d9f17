"""Structured Streaming runners and operators."""
