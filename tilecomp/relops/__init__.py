"""Relational operators around arrays."""
