"""Ranks, measures and search."""
