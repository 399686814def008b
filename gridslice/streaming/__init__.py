"""Feeds that append to volumes over time."""
