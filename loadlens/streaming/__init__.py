"""Structured Streaming forms of both tasks."""
