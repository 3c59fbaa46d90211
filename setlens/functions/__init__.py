"""Closed forms, portable hashes, and functions for SQL."""
