"""Structured Streaming operators on edges and events."""
