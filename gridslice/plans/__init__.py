"""Grids, layouts and plans: what is read, worked out without data."""
