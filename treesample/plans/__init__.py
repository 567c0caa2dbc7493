"""Patterns, their compilation to regular expressions, and the descent over the path summary."""
