"""Slower ways to the same answers."""
