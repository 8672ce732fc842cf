"""Costs and sizes."""
