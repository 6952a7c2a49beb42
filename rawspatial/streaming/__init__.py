"""Continuously updated data with Structured Streaming."""
