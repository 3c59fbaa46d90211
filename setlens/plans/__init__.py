"""Sizing, sharding and the query catalogue."""
