"""Utility tasks and error measures."""
