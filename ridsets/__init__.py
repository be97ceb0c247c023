"""Compressed sets of sorted integers for Spark."""
