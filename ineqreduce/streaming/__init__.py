"""Incremental frontiers and reduced streams."""
