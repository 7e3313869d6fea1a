"""Sketches and counters over streams."""
