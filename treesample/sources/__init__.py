"""Builders of node tables from relational tables, markup and JSON, and writers back to files."""
