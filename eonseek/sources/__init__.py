"""Readers, sinks and the object collections built from the given tables."""
