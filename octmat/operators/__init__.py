"""Builders, store operations, lookups and measures."""
