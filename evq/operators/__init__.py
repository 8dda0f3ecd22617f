"""Operators on stream databases and query sets."""
