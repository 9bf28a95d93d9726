"""Readers and graph adapters."""
