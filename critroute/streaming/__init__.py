"""Streams of queries and of changing costs."""
