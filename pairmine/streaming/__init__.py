"""Structured Streaming over pairs and events."""
