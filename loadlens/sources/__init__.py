"""Readings from tables, files and streams, and sinks."""
