"""Integrity counters over streams."""
