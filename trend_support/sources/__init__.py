"""Readers, a synthetic series source, and sinks."""
