"""Grids, bitmap indexes, clustering, ranking, whole queries and measures."""
