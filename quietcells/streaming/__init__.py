"""Releases over unbounded tables."""
