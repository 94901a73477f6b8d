"""Relational and kernel operators."""
