"""Readers, sinks and the corpora derived from the given tables."""
