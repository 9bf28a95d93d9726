"""Run traces and plan checks."""
