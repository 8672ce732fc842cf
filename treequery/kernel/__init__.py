"""Passes over one document held as arrays, in preorder."""
