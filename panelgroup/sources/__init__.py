"""Readers, declared schemas, derived views and sinks."""
