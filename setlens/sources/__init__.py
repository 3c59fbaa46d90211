"""Readers, synthetic keys and sinks."""
