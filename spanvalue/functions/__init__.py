"""Curves, codecs and the SQL surface."""
