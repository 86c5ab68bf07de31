"""Logical sources and sinks."""
