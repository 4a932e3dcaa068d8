"""Grids, bounds, the two-phase search, its baselines, feedback and measures."""
