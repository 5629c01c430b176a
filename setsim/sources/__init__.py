"""Readers, set collections, and sinks."""
