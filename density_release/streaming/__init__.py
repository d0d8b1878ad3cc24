"""Structured Streaming twin of the batch release."""
