"""Streaming windows and maintenance."""
