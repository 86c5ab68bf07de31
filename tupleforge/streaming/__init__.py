"""Continuous generation of tuples."""
