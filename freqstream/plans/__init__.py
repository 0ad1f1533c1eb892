"""Relational plans that several operators share."""
