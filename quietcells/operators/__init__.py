"""Distributed methods on frames."""
