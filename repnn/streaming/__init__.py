"""Streams of queries and of points against a static index."""
