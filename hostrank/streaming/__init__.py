"""Changing graphs."""
