"""Whole methods, workloads and their registry."""
