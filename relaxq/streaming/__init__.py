"""Incremental skylines over streams."""
