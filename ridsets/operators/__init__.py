"""DataFrame operators: building lists, encoding, set operations."""
