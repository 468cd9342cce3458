"""Structured Streaming around the tree."""
