"""Tables, encoded indexes, generated sets, shared storage."""
