"""Structured Streaming over events and update logs."""
