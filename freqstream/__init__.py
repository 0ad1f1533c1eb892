"""Frequency aggregates over high-volume streams, expressed as Spark plans."""
