"""Streaming maintenance and windows."""
