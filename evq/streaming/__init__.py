"""Queries and databases over unbounded streams."""
