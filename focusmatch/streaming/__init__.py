"""Incremental forms on streams."""
