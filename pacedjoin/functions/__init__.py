"""Derived inputs, statistics and measures."""
