"""Structured Streaming over event edges."""
