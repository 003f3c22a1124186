"""Structured Streaming around a growing event graph."""
