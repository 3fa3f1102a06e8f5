"""Streams of readings and of series."""
