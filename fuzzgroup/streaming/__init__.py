"""Grids and rankings over streams of events."""
