"""Structured Streaming over metric readings."""
