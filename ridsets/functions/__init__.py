"""SQL functions over encoded sets."""
