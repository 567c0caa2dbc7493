"""Incremental summaries and samples of trees that arrive as streams."""
