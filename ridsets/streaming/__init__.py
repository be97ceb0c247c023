"""Incremental list building on streams."""
