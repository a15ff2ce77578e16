"""Similarities and user-defined functions."""
