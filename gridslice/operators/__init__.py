"""Stores, slices, measures, sweeps and images."""
