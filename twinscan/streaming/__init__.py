"""Incremental search and standing alerts on streams."""
