"""Expressions, query-level methods, workloads and advice."""
