"""Structured Streaming around rasters."""
