"""Spans and searches over streams."""
