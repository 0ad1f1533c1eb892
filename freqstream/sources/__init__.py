"""Streams on tables and files, and where results go."""
