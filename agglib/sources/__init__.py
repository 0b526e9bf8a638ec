"""Readers, column registration and sinks."""
